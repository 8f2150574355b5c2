"""Exact Jaccard self-join of documents on word n-grams, by universe partition.

The universe of n-grams is hashed into segments; their number is set by the size band of the
smaller set, so that two sets similar enough differ in at most H n-grams and H + 1 segments would
each have to differ.  An index holds every segment of every set, and for part of the segments the
subsets with one n-gram deleted.  The larger set of a pair probes: it spends H + 1 units on its own
segments, one unit for an exact match, two for a match up to one deletion, choosing those that are
least likely to be crowded (estimated from a sketch of frequent n-grams over all documents).  By
the pigeonhole principle every similar pair meets in some bucket.  Pairs that meet are first held
against a lower bound on their difference, then verified exactly on their full sets.

Crowded buckets are not expanded into all pairs: a hub is compared with every member, links are
merged into components, and only members of different components meet in pairs after that.  Links
inside a component that a crowded bucket touches are then counted exactly by tiles: its sets are dealt
to blocks, and each two blocks count the links between their sets as a product of matrices.

All steps name a set by its hash and work on one document of each set; copies only add to counts.

Cases: a null, empty or blank text has the empty set and links with nothing; a text with fewer
words than n has its whole word sequence as its only n-gram; long texts are read whole; equal rows
are linked with each other; one id with several texts gives a row for each; rows without an id are
linked like others, and stand for a component only if no row in it has one; extra columns are not
read; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from querydelta.shipping import ship

from . import textscan as ts
from .common import components, settled, tidy
from .bpe_codec import _pack, _unpack

#: Buckets of at most so many sets are expanded into pairs at once.
SMALL_BUCKET = 8
#: Members of a larger bucket that are compared with all others first; pairs of a hub in one task, about.
HUBS, SPREAD = 2, 1024
#: Sets and n-grams in a block of a component, about; n-grams of a tile that are multiplied at once.
BLOCK_SETS, BLOCK_ITEMS, COLUMNS = 1024, 2_000_000, 2048
#: Slots of the table of the sets with most copies, whose copies are not indexed one by one.
COPY_SLOTS = 1 << 16
#: N-grams whose index entries make a part, about; most parts.
PART_ITEMS, MOST_PARTS = 1_000_000, 100_000
#: Cells of the sketch of frequent n-grams, and of a set's histogram.
SKETCH, BINS = 1 << 18, 128
#: Bits of the filter that keeps the sets of unmatched documents from being shuffled.
FILTER_BITS = 1 << 24
_SEED = np.uint64(0x5851F42D4C957F2D)


class Bands:
    """Size bands for a similarity of `num` / 100."""

    def __init__(self, percent: int):
        self.percent = percent
        lo, highs = 1, []
        while lo < 1 << 31:
            highs.append(max(lo, lo * 3 // 2))
            lo = highs[-1] + 1
        self.high = np.array(highs, np.int64)
        self.segments = self.budget(self.high * 100 // percent, self.high)
        #: of the first so many segments the one-deletion subsets are indexed too
        self.deletable = np.where(self.high <= 64, self.segments, self.segments // 8)

    def budget(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """Units to spend: one more than the largest difference of similar sets of sizes x and y."""
        return (x + y) * (100 - self.percent) // (100 + self.percent) + 1

    def of(self, sizes: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.high, sizes)


def ngram_sets(raw: np.ndarray, offsets: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """(sorted distinct n-gram hashes of each text, one text after the other; offsets)."""
    starts, ends = ts.plain_words(raw, offsets)
    words = ts.hashes(ts.lower_ascii(raw), starts, ends)
    first = np.searchsorted(starts, offsets)
    count = np.diff(first)
    size = np.where(count >= n, count - n + 1, np.minimum(count, 1))
    at = np.append(0, np.cumsum(size))
    place = np.arange(at[-1]) + np.repeat(first[:-1] - at[:-1], size)
    span = np.repeat(np.minimum(count, n), size)
    out = span.astype(np.uint64) * _SEED
    for k in range(n):
        use = span > k
        out[use] = ts.mix(out[use] * ts._ODD + words[place[use] + k])
    keep = np.ones(len(out), bool)
    for a, b in zip(at[:-1].tolist(), at[1:].tolist()):
        if b - a > 1:
            own = out[a:b]
            own.sort()
            keep[a + 1 : b] = own[1:] != own[:-1]
    return out[keep], np.append(0, np.cumsum(keep))[at]


def _sum_by(values: np.ndarray, at: np.ndarray) -> np.ndarray:
    total = np.append(np.uint64(0), np.cumsum(values, dtype=np.uint64))
    return total[at[1:]] - total[at[:-1]]


def set_keys(tokens: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """128 bits that name each set."""
    size = np.diff(at).astype(np.uint64)
    a = _sum_by(ts.mix(tokens + np.uint64(11)), at)
    b = _sum_by(ts.mix(tokens ^ _SEED), at)
    return ts.mix(a + size * _SEED).view(np.int64), ts.mix(b + size).view(np.int64)


def signatures(tokens: np.ndarray, at: np.ndarray, bands: Bands, crowd: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(signature, set, whether it probes) of all sets: index entries in their own band, probes in
    it and in the bands below that can hold similar sets.  crowd: estimated documents per cell."""
    sizes = np.diff(at)
    own = bands.of(np.maximum(sizes, 1))
    out: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    some = np.flatnonzero(sizes > 0)
    for step in range(64):
        band = own - step
        reach = some[(band[some] >= 0)]
        if step:
            reach = reach[bands.high[band[reach]] * 100 >= sizes[reach] * bands.percent]
        if not len(reach):
            break
        out += _band_signatures(tokens, at, reach, band[reach], bands, crowd, own=not step)
    if not out:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, bool)
    return tuple(np.concatenate(x) for x in zip(*out))  # type: ignore[return-value]


def _band_signatures(tokens, at, sets, band, bands: Bands, crowd, own: bool) -> list:
    sizes = np.diff(at)[sets]
    flat, _ = ts.ragged(at[:-1], np.diff(at), sets)
    token = tokens[flat]
    owner = np.repeat(np.arange(len(sets)), sizes)
    m = bands.segments[band]
    base = np.append(0, np.cumsum(m))
    salt = ts.mix(band.astype(np.uint64) + np.uint64(77))
    segment = (ts.mix(token ^ salt[owner]) % m[owner].astype(np.uint64)).astype(np.int64) + base[owner]
    order = np.argsort(segment, kind="stable")
    segment, token, owner = segment[order], token[order], owner[order]
    value = ts.mix(token + _SEED)
    head = np.flatnonzero(np.append(True, segment[1:] != segment[:-1]))
    bound = np.append(head, len(segment))
    total, count = _sum_by(value, bound), np.diff(bound)
    which, who = segment[head], owner[head]
    local = which - base[who]
    name = ts.mix(local.astype(np.uint64) * ts._ODD + salt[who])
    exact = ts.mix(total + name)
    group = np.repeat(np.arange(len(head)), count)
    minus = ts.mix(total[group] - value + name[group])
    can = (local < bands.deletable[band][who]) & (count > 1)
    void = np.ones(base[-1], bool)
    void[which] = False
    void = np.flatnonzero(void)
    void_owner = np.searchsorted(base, void, "right") - 1
    void_sig = ts.mix(ts.mix((void - base[void_owner]).astype(np.uint64) * ts._ODD + salt[void_owner]))
    other = np.uint64(0xA5A5A5A5A5A5A5A5)
    out = []

    def emit(sig, own_set, probes):
        out.append((sig, sets[own_set], np.full(len(sig), probes)))

    if own:
        emit(exact, who, False)
        emit(void_sig, void_owner, False)
        drop = can[group]
        emit(ts.mix(minus[drop] ^ other), owner[drop], False)
    # spending: a first unit on any segment that isn't empty, a second one where deletions are
    # indexed; the cheapest units are taken, empty segments only if nothing else is left
    seen = crowd[(token & np.uint64(SKETCH - 1)).astype(np.int64)]
    least = np.minimum.reduceat(seen, head) if len(head) else seen[:0]
    cost1 = least + 1.0 / count
    cost2 = least + 2.0 + count
    unit_owner = np.concatenate([who, who[can], void_owner])
    unit_cost = np.concatenate([cost1, cost2[can], np.full(len(void), 1e12)])
    unit_at = np.concatenate([np.arange(len(head)), np.flatnonzero(can) + len(head), np.arange(len(void)) + 2 * len(head)])
    rank = np.lexsort((unit_cost, unit_owner))
    start = np.searchsorted(unit_owner[rank], np.arange(len(sets)))
    need = bands.budget(sizes, np.minimum(sizes, bands.high[band]))
    taken = unit_at[rank[np.arange(len(rank)) - start[unit_owner[rank]] < need[unit_owner[rank]]]]
    one = taken[taken < len(head)]
    two = taken[(taken >= len(head)) & (taken < 2 * len(head))] - len(head)
    none = taken[taken >= 2 * len(head)] - 2 * len(head)
    emit(exact[one], who[one], True)
    emit(void_sig[none], void_owner[none], True)
    emit(ts.mix(exact[two] ^ other), who[two], True)
    twice = np.zeros(len(head), bool)
    twice[two] = True
    drop = twice[group]
    emit(minus[drop], owner[drop], True)
    return out


def _bucket_rows(sig, doc, size, probes, percent: int, part: int) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """From all entries of one part: (pairs to compare and in how many tasks to spread those of the
    second one, members of large buckets)."""
    order = np.argsort(sig, kind="stable")
    sig, doc, size, probes = sig[order], doc[order], size[order], probes[order]
    head = np.flatnonzero(np.append(True, sig[1:] != sig[:-1]))
    count = np.diff(np.append(head, len(sig)))
    any_probe = np.add.reduceat(probes.astype(np.int64), head) > 0
    index = np.add.reduceat((~probes).astype(np.int64), head) > 0
    use = np.flatnonzero((count > 1) & any_probe & index)
    pairs, members = [], []
    small = use[count[use] <= 2 * SMALL_BUCKET]
    for c in np.unique(count[small]).tolist():
        h = head[small[count[small] == c]]
        for i in range(c):
            for j in range(c):
                if i != j:
                    x, y = h + i, h + j
                    ok = probes[x] & ~probes[y] & (doc[x] != doc[y]) & (size[y] <= size[x]) & (size[y] * 100 >= size[x] * percent)
                    both = np.sort(np.stack([doc[x[ok]], doc[y[ok]]]), axis=0)
                    pairs.append(np.concatenate([both, np.ones((1, both.shape[1]), np.int64)]))
    for k in use[count[use] > 2 * SMALL_BUCKET].tolist():
        span = slice(head[k], head[k] + count[k])
        d, first = np.unique(doc[span], return_index=True)
        if len(d) < 2:
            continue
        s = size[span][first]
        for hub in np.argsort(ts.mix(d.astype(np.uint64)))[:HUBS].tolist():
            ok = (np.minimum(s, s[hub]) * 100 >= np.maximum(s, s[hub]) * percent) & (d != d[hub])
            spread = -(-len(d) // SPREAD)
            other = np.full(int(ok.sum()), d[hub])
            both = np.stack([d[ok], other]) if spread > 1 else np.sort(np.stack([d[ok], other]), axis=0)
            pairs.append(np.concatenate([both, np.full((1, len(other)), spread)]))
        members.append(np.stack([d, np.full(len(d), np.int64(part << 32) + np.int64(sig[head[k]]))]))
    return pairs, members


def ngram_join(docs: DataFrame, n: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, n_shingles (size of the set), component_id (the smallest id reachable by links) and n_links
    (other documents linked directly), a link being 100 * intersection >= percent * union."""
    join = _Join(docs, n, percent, id_col, text_col)
    counts = join.link_counts()
    sets = join.sets.join(join.label, join.sets["sid"] == join.label["id"], "left").drop("id").join(counts, "sid", "left")
    sets = sets.select("k1", "k2", "rep", F.coalesce("component", "sid").alias("c"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"))
    # a set that links with nothing and has no copy needs no row of the table
    sets = settled(sets.where("n_links > 0"))
    least = sets.groupBy("c").agg(F.min("rep").alias("component_id"))
    told = sets.join(least, "c").select("k1", "k2", "n_links", "component_id")
    out = join.rows.join(told, ["k1", "k2"], "left")
    return out.select(F.col("doc_id").alias(id_col), F.col("n").alias("n_shingles"), F.when(F.col("n_links").isNull(), F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"))


def similar_pairs(docs: DataFrame, n: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, DataFrame]:
    """(links a, b, shared between distinct sets, one document standing for each set: enough of them to
    connect what is similar; sets: rep, copies, n)."""
    join = _Join(docs, n, percent, id_col, text_col)
    a, b = (join.sets.select(F.col("sid").alias(f"_{x}"), F.col("rep").alias(x)) for x in "ab")
    links = join.links.toDF("_a", "_b", "shared").join(a, "_a").join(b, "_b")
    return links.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), "shared"), join.sets.select("rep", "copies", "n")


class _Join:
    """The join's settled tables: rows (doc_id, n, k1, k2), sets (k1, k2, sid, rep, copies, n, bins),
    links (a, b, shared) of sids that connect what is similar, label (id, component) of linked sids and
    crowded (k1), the sets in crowded buckets, or None."""

    def __init__(self, docs: DataFrame, n: int, percent: int, id_col: str, text_col: str):
        spark = docs.sparkSession
        ship(spark)
        self.n, self.percent = n, percent
        self.least = 2 * max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
        self.docs = docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
        found = settled(docs.mapInArrow(_features(n), "doc_id long, n long, k1 long, k2 long, bins binary, sketch boolean"))
        crowd = np.zeros(SKETCH)
        for slot, hits in found.where("sketch").groupBy("k1").agg(F.sum("n")).collect():  # at most SKETCH rows
            crowd[slot] = hits
        found = found.where("not sketch")
        self.rows = found.select("doc_id", "n", "k1", "k2")
        sets = found.where("n > 0").groupBy("k1", "k2").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies"), F.first("n").alias("n"), F.first("bins").alias("bins"))
        self.sets = settled(sets.withColumn("sid", F.monotonically_increasing_id()))
        items = self.sets.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n")).first().n
        self.parts = min(MOST_PARTS, max(self.least, -(-items // PART_ITEMS)))
        met = settled(_meetings(docs, n, percent, self.parts, spark.sparkContext.broadcast(crowd), self._copied()))
        tidy(spark)
        pairs = met.where("body is null").groupBy("a", "b").agg(F.max("spread").cast("int").alias("spread"))
        self.links = self.verified(pairs)
        self.label = components(self.links.select("a", "b"))
        tidy(spark)
        members = met.where("body is not null").select(F.col("a").alias("part"), "body")
        self.crowded = None
        if members.isEmpty():
            return
        told = self.sets.join(self.label, F.col("sid") == F.col("id"), "left").select(F.col("k1").alias("doc_id"), F.col("sid").alias("rep"), F.coalesce("component", "sid").alias("c"), "n", "bins")
        more = settled(_crowded_pairs(members, told, self.parts, percent).distinct())
        tidy(spark)
        if not more.isEmpty():
            named = self.sets.select("sid", "k1")
            more = more.join(named.toDF("a", "ka"), "a").join(named.toDF("b", "kb"), "b").select(F.least("ka", "kb").alias("a"), F.greatest("ka", "kb").alias("b"), F.lit(1).alias("spread")).distinct()
            self.links = self.links.union(self.verified(more))
            tidy(spark)
            self.label = components(self.links.select("a", "b"))
        self.crowded = settled(members.select("body").mapInArrow(_member_names, "k1 long").distinct())

    def _copied(self):
        """Broadcast (k1, k2, rep): per slot of a table of fixed size the set with most copies.  Only the
        document that stands for it is indexed, so that a large group of copies is one entry."""
        slot = F.pmod("k1", F.lit(COPY_SLOTS))
        most = self.sets.where("copies > 1 and rep is not null").groupBy(slot.alias("slot")).agg(F.max_by(F.struct("k1", "k2", "rep"), F.struct("copies", "k1", "k2")).alias("s"))
        table = np.zeros((3, COPY_SLOTS), np.int64)
        have = np.zeros(COPY_SLOTS, bool)
        for r in most.collect():  # at most COPY_SLOTS rows
            table[:, r.slot], have[r.slot] = r.s, True
        return self.docs.sparkSession.sparkContext.broadcast((table, have))

    def items_of(self, sets: DataFrame) -> DataFrame:
        """(k1, k2, items) of the given sets (k1, k2, rep) and of a few others: the n-grams of the
        documents that stand for them, found by a filter of bounded size so that other texts are not
        shuffled."""
        docs, n = self.docs, self.n
        bit = lambda c: F.pmod(F.xxhash64(c), F.lit(FILTER_BITS))
        words = sets.select(F.shiftright(bit("rep"), 6).alias("w"), F.expr(f"shiftleft(1L, cast(pmod(pmod(xxhash64(rep), {FILTER_BITS}), 64) as int))").alias("b")).groupBy("w").agg(F.bit_or("b").alias("b"))
        bits = np.zeros(FILTER_BITS // 64, np.int64)
        for w, b in words.collect():  # at most FILTER_BITS / 64 rows
            bits[w] = b
        shared = docs.sparkSession.sparkContext.broadcast(bits)

        def wanted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            bits = shared.value
            for batch in batches:
                at_bit = batch.column(1).to_numpy()
                raw, offsets = ts.buffers(batch.column(0).filter(pa.array((bits[at_bit >> 6].view(np.uint64) >> (at_bit & 63).astype(np.uint64)) & np.uint64(1) == 1)))
                for i, j in ts.windows(offsets):
                    tokens, at = ngram_sets(raw[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i], n)
                    k1, k2 = set_keys(tokens, at)
                    yield pa.RecordBatch.from_arrays([pa.array(k1), pa.array(k2), pa.ListArray.from_arrays(pa.array(at, pa.int32()), pa.array(tokens.view(np.int64)))], names=["k1", "k2", "items"])

        return docs.select("text", bit("doc_id").alias("bit")).mapInArrow(wanted, "k1 long, k2 long, items array<long>")

    def verified(self, pairs: DataFrame) -> DataFrame:
        """Of pairs (a, b, spread) of set names those similar, as sids with the size of the
        intersection.  What stands at b in pairs of spread > 1 is copied to as many tasks."""
        percent = self.percent

        def bounded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                na, nb = batch.column("na").to_numpy(), batch.column("nb").to_numpy()
                most = (na + nb) * (100 - percent) // (100 + percent)
                p, q = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint8).reshape(-1, BINS).astype(np.int16) for c in ("pa", "pb"))
                ok = (np.abs(p - q).sum(axis=1) <= most) & (np.minimum(na, nb) * 100 >= np.maximum(na, nb) * percent)
                yield batch.filter(pa.array(ok)).select(list(range(batch.num_columns - 2)))

        sa, sb = (self.sets.select(F.col("k1").alias(f"k1{x}"), F.col("k2").alias(f"k2{x}"), F.col("sid").alias(x), F.col("n").alias(f"n{x}"), F.col("rep").alias(f"r{x}"), F.col("bins").alias(f"p{x}")) for x in "ab")
        pairs = settled(pairs.select(F.col("a").alias("k1a"), F.col("b").alias("k1b"), "spread", F.expr("cast(pmod(xxhash64(a), spread) as int)").alias("salt")))
        hubs = settled(pairs.where("spread > 1").select("k1b", "spread").distinct())

        def copied(right: DataFrame) -> DataFrame:
            """The right side of a join on b: once for common pairs, and once per task for hubs."""
            own = right.withColumn("spread", F.lit(1)).withColumn("salt", F.lit(0))
            return own if hubs.isEmpty() else own.unionByName(right.join(hubs, "k1b").withColumn("salt", F.explode(F.sequence(F.lit(0), F.col("spread") - 1))))

        on_b = ["k1b", "spread", "salt"]
        both = pairs.join(sa, "k1a").join(copied(sb), on_b).where("a <> b")
        columns = ["a", "b", "k1a", "k2a", "k1b", "k2b", "spread", "salt", "na", "nb", "ra", "rb"]
        left = settled(both.select(*columns, "pa", "pb").mapInArrow(bounded, "a long, b long, k1a long, k2a long, k1b long, k2b long, spread int, salt int, na long, nb long, ra long, rb long"))
        del both
        tidy(self.docs.sparkSession)
        items = self.items_of(left.select(F.explode(F.array("ra", "rb")).alias("rep")))
        one = left.join(copied(items.toDF("k1b", "k2b", "sb")), [*on_b, "k2b"]).select("a", "b", "k1a", "k2a", "na", "nb", "sb")
        two = one.join(items.toDF("k1a", "k2a", "sa"), ["k1a", "k2a"]).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), "na", "nb", F.size(F.array_intersect("sa", "sb")).cast("long").alias("shared"))
        return settled(two.where(f"100 * shared >= {percent} * (na + nb - shared)").select("a", "b", "shared").distinct())

    def link_counts(self) -> DataFrame:
        """(sid, links): documents of other sets that each set's documents link with."""
        links = self.links.select("a", "b")
        copies = self.sets.select("sid", "copies")
        if self.crowded is None:
            return self._summed(links, copies)
        nodes = self.label.join(self.sets.select("sid", "k1", "n"), F.col("id") == F.col("sid")).join(self.crowded.select("k1", F.lit(1).alias("crowd")), "k1", "left")
        size = nodes.groupBy("component").agg(F.count("*").alias("sets"), F.sum("n").alias("items"), F.max("crowd").alias("crowd"))
        known = links.join(self.label, F.col("a") == F.col("id")).groupBy("component").agg(F.count("*").alias("known"))
        # in other components all pairs that meet were verified one by one
        open_ = size.where("crowd = 1 and sets > 2").join(known, "component").where("2 * known < sets * (sets - 1)")
        blocks = F.greatest(F.ceil(F.col("sets") / BLOCK_SETS), F.ceil(F.col("items") / BLOCK_ITEMS)).cast("int")
        open_ = settled(open_.select("component", blocks.alias("blocks")))
        if open_.isEmpty():
            return self._summed(links, copies)
        tidy(self.docs.sparkSession)
        inside = settled(self.label.join(open_, "component").select(F.col("id").alias("sid"), "component", "blocks"))
        rest = links.join(inside.select(F.col("sid").alias("a")), "a", "left_anti")
        return self._summed(rest, copies).union(self._tiled(inside))

    @staticmethod
    def _summed(links: DataFrame, copies: DataFrame) -> DataFrame:
        both = links.union(links.select("b", "a")).toDF("to", "sid")
        return both.join(copies.withColumnRenamed("sid", "to"), "to").groupBy("sid").agg(F.sum("copies").alias("links"))

    def _tiled(self, inside: DataFrame) -> DataFrame:
        """(sid, links) of the sets (sid, component, blocks) by tiles: block x of a component against
        its block y, x <= y."""
        sets = settled(self.sets.drop("bins").join(inside, "sid"))
        full = sets.join(self.items_of(sets.select("rep")).dropDuplicates(["k1", "k2"]), ["k1", "k2"])
        full = full.withColumn("own", F.expr("cast(pmod(xxhash64(sid), blocks) as int)")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
        tiles = full.select("component", F.least("own", "other").alias("x"), F.greatest("own", "other").alias("y"), (F.col("own") > F.col("other")).alias("side"), "sid", "copies", "items")
        tiles = tiles.repartition(self.least, "component", "x", "y").sortWithinPartitions("component", "x", "y", "side")
        return settled(tiles.mapInArrow(_tile_counts(self.percent), "sid long, links long").groupBy("sid").agg(F.sum("links").alias("links")))


def _member_names(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for body in batch.column(0).to_pylist():
            yield pa.RecordBatch.from_arrays([pa.array(np.unique(np.frombuffer(_unpack(body)[0], np.int64)))], names=["k1"])


def _tile_counts(percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def flat() -> Iterator[tuple]:
            for batch in batches:
                heads = zip(*(batch.column(c).to_pylist() for c in ("component", "x", "y", "side", "sid", "copies")))
                yield from zip(heads, (v.values.to_numpy() for v in batch.column("items")))

        for (_, x, y), group in groupby(flat(), key=lambda r: r[0][:3]):
            sides: list[list] = [[], []]
            for head, items in group:
                sides[head[3]].append((*head[4:], items))
            left, right = sides[0], sides[0] if x == y else sides[1]
            if not left or not right:
                continue
            sids, copies, sets = (list(c) for c in zip(*left))
            sids2, copies2, sets2 = (list(c) for c in zip(*right))
            hit = similar_matrix(sets, sets2, percent)
            sids, sids2, copies, copies2 = (np.array(v, np.int64) for v in (sids, sids2, copies, copies2))
            hit &= sids[:, None] != sids2
            yield pa.RecordBatch.from_arrays([pa.array(sids), pa.array(hit @ copies2)], names=["sid", "links"])
            if x != y:
                yield pa.RecordBatch.from_arrays([pa.array(sids2), pa.array(copies @ hit)], names=["sid", "links"])

    return run


def similar_matrix(left: list[np.ndarray], right: list[np.ndarray], percent: int) -> np.ndarray:
    """Which sets of `left` and `right`, sorted arrays of distinct integers, are similar: intersection
    sizes are a product of membership matrices, taken over some n-grams at a time."""
    sizes = [np.array([len(v) for v in side], np.int64) for side in (left, right)]
    flats = [np.concatenate(side) for side in (left, right)]
    names = np.intersect1d(flats[0], flats[1])
    kind = np.float32 if max(v.max() for v in sizes) < 1 << 24 else np.float64
    shared = np.zeros((len(left), len(right)), kind)
    rows, cols = [], []
    for flat, size in zip(flats, sizes):
        at = np.minimum(np.searchsorted(names, flat), max(0, len(names) - 1))
        ok = names[at] == flat if len(names) else np.zeros(len(flat), bool)
        order = np.argsort(at[ok], kind="stable")
        rows.append(np.repeat(np.arange(len(size)), size)[ok][order])
        cols.append(at[ok][order])
    for k in range(0, len(names), COLUMNS):
        wide = min(COLUMNS, len(names) - k)
        both = []
        for side in range(2):
            a, b = np.searchsorted(cols[side], [k, k + wide])
            m = np.zeros((len(sizes[side]), wide), kind)
            m[rows[side][a:b], cols[side][a:b] - k] = 1
            both.append(m)
        shared += both[0] @ both[1].T
    return 100 * shared.astype(np.int64) >= percent * (sizes[0][:, None] + sizes[1] - shared.astype(np.int64))


def _features(n: int):
    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen, total = np.zeros(SKETCH, np.int64), 0
        for batch in batches:
            raw, offsets = ts.buffers(batch.column(1))
            for i, j in ts.windows(offsets):
                tokens, at = ngram_sets(raw[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i], n)
                k1, k2 = set_keys(tokens, at)
                # exact copies in a window count once
                _, first = np.unique(k1, return_index=True)
                flat, _ = ts.ragged(at[:-1], np.diff(at), first)
                seen += np.bincount((tokens[flat] & np.uint64(SKETCH - 1)).astype(np.int64), minlength=SKETCH)
                total += len(flat)
                cell = (ts.mix(tokens) % np.uint64(BINS)).astype(np.int64) + np.repeat(np.arange(j - i) * BINS, np.diff(at))
                bins = np.minimum(np.bincount(cell, minlength=(j - i) * BINS), 255).astype(np.uint8).tobytes()
                yield _feature_rows(batch.column(0).slice(i, j - i), np.diff(at), k1, k2, [bins[k * BINS : (k + 1) * BINS] for k in range(j - i)], False)
        heavy = np.flatnonzero(seen >= max(8, 6 * total / SKETCH))
        yield _feature_rows(pa.nulls(len(heavy), pa.int64()), seen[heavy], heavy, heavy, [None] * len(heavy), True)

    return features


def _meetings(docs: DataFrame, n: int, percent: int, parts: int, crowd_shared, copied_shared) -> DataFrame:
    """Sets that share a bucket, by their names: pairs (a, b, spread) to compare, and members of crowded
    buckets by the part of their name (a) as bodies."""
    bands = Bands(percent)
    held_most = max(1 << 20, 16 * parts)

    def entries(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        crowd, (copied, have_copied) = crowd_shared.value, copied_shared.value
        for batch in batches:
            raw, offsets = ts.buffers(batch.column(1))
            no_id = batch.column(0).is_null().to_numpy(zero_copy_only=False)
            ids = batch.column(0).fill_null(0).to_numpy(zero_copy_only=False)
            have: list[tuple] = []
            sizes, names = np.zeros(batch.num_rows, np.uint32), np.zeros(batch.num_rows, np.int64)
            keys = np.zeros(0, np.int64)
            held = 0
            for i, j in ts.windows(offsets):
                tokens, at = ngram_sets(raw[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i], n)
                sizes[i:j] = np.diff(at)
                k1, k2 = set_keys(tokens, at)
                names[i:j] = k1
                # one entry per set: sets are told apart by both of their keys
                _, first = np.unique(k1 * np.int64(3) + k2, return_index=True)
                slot = k1[first] % COPY_SLOTS
                copy = have_copied[slot] & (copied[0][slot] == k1[first]) & (copied[1][slot] == k2[first])
                # the document that stands for such a set may be another of the window
                for at_copy in np.flatnonzero(copy).tolist():
                    mine = np.flatnonzero((k1 == k1[first[at_copy]]) & (k2 == k2[first[at_copy]]) & (ids[i:j] == copied[2][slot[at_copy]]) & ~no_id[i:j])
                    copy[at_copy] = not len(mine)
                first = first[~copy]
                first = np.sort(first[~np.isin((k1 * np.int64(3) + k2)[first], keys)])
                keys = np.append(keys, (k1 * np.int64(3) + k2)[first])
                flat, _ = ts.ragged(at[:-1], np.diff(at), first)
                sig, own, probes = signatures(tokens[flat], np.append(0, np.cumsum(np.diff(at)[first])), bands, crowd)
                have.append((sig, (first[own] + i).astype(np.uint32), probes))
                held += len(sig)
                if held > held_most or j == batch.num_rows:
                    yield from _dealt(have, names, sizes, parts)
                    have, held = [], 0

    def candidates(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def flat() -> Iterator[tuple[int, bytes]]:
            for batch in batches:
                yield from zip(batch.column(0).to_pylist(), batch.column(1).to_pylist())

        for part, group in groupby(flat(), key=lambda x: x[0]):
            sig, doc, size, probes = zip(*(_undealt(body) for _, body in group))
            pairs, members = _bucket_rows(np.concatenate(sig), np.concatenate(doc), np.concatenate(size), np.concatenate(probes), percent, part)
            if pairs:
                yield from _pair_rows(np.concatenate(pairs, axis=1))
            if members:
                doc_, bucket = np.concatenate(members, axis=1)
                yield from _packed_rows(_place(doc_, parts), [doc_, bucket])

    dealt = docs.select("doc_id", "text").mapInArrow(entries, "part long, body binary").repartition(parts, "part").sortWithinPartitions("part")
    return dealt.mapInArrow(candidates, "a long, b long, spread long, body binary")


#: Members of a crowded bucket that are compared at once.
ROWS_AT_ONCE = 4096


def _crowded_pairs(members: DataFrame, told: DataFrame, parts: int, percent: int) -> DataFrame:
    """Pairs to verify from crowded buckets: all members of different components, but for those whose
    histograms differ too much."""

    def placed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            part = _place(batch.column(0).to_numpy(), parts)
            yield pa.RecordBatch.from_arrays([pa.array(part), pa.array([0] * len(part), pa.int32()), pa.nulls(len(part), pa.binary()), *batch.columns], names=["part", "kind", "body", *batch.schema.names])

    def labelled(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Members by document part: with what is known of each document, sent back to the buckets."""
        facts: dict[int, list[tuple]] = {}
        at = None
        for batch in batches:
            for part, kind, body, doc, rep, c, size, bins in zip(*(x.to_pylist() for x in batch.columns)):
                if part != at:
                    at, facts = part, {}
                if not kind:
                    facts.setdefault(doc, []).append((rep, c, size, bins))
                    continue
                docs_, bucket = (np.frombuffer(x, np.int64) for x in _unpack(body))
                used, local = np.unique(docs_, return_inverse=True)
                have = [f for d in used.tolist() for f in facts[d]]
                several = np.array([len(facts[d]) for d in used.tolist()], np.int64)  # sets of one name
                local, n = ts.ragged(np.cumsum(several) - several, several, local)
                bucket = np.repeat(bucket, n)
                for p, one in _by_place(bucket >> 32):
                    mine, back = np.unique(local[one], return_inverse=True)
                    rows = [have[k] for k in mine.tolist()]
                    cols = [np.array([r[k] for r in rows], np.int64) for k in range(3)]
                    yield pa.RecordBatch.from_arrays([pa.array([p], pa.int64()), pa.array([_pack([bucket[one], back.astype(np.uint32), *cols, b"".join(r[3] for r in rows)])], pa.binary())], names=["part", "body"])

    def compared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def flat() -> Iterator[tuple[int, bytes]]:
            for batch in batches:
                yield from zip(batch.column(0).to_pylist(), batch.column(1).to_pylist())

        for _, group in groupby(flat(), key=lambda x: x[0]):
            bucket, local, tables, base = [], [], [], 0
            found: list[np.ndarray] = []
            for _, body in group:
                b, back, rep, c, size, bins = _unpack(body)
                bucket.append(np.frombuffer(b, np.int64))
                local.append(np.frombuffer(back, np.uint32).astype(np.int64) + base)
                tables.append((np.frombuffer(rep, np.int64), np.frombuffer(c, np.int64), np.frombuffer(size, np.int64), np.frombuffer(bins, np.uint8).reshape(-1, BINS)))
                base += len(tables[-1][0])
            rep, c, size, bins = (np.concatenate(x) for x in zip(*tables))
            bucket, local = np.concatenate(bucket), np.concatenate(local)
            order = np.argsort(bucket, kind="stable")
            bucket, local = bucket[order], local[order]
            head = np.flatnonzero(np.append(True, bucket[1:] != bucket[:-1]))
            for a, b in zip(head.tolist(), [*head[1:].tolist(), len(bucket)]):
                row = local[a:b]
                _, first = np.unique(rep[row], return_index=True)
                row = row[first]
                kinds, count = np.unique(c[row], return_counts=True)
                if len(kinds) < 2:
                    continue
                # whoever is not in the largest component meets all
                left = row[c[row] != kinds[np.argmax(count)]]
                for i in range(0, len(left), 16):
                    x = left[i : i + 16]
                    for j in range(0, len(row), ROWS_AT_ONCE):
                        y = row[j : j + ROWS_AT_ONCE]
                        most = (size[x][:, None] + size[y]) * (100 - percent) // (100 + percent)
                        near = (c[x][:, None] != c[y]) & (np.abs(size[x][:, None] - size[y]) <= most)
                        p, q = np.nonzero(near)
                        gap = np.zeros(len(p), np.int64)
                        for k in range(0, len(p), 1 << 14):
                            u, v = bins[x[p[k : k + (1 << 14)]]], bins[y[q[k : k + (1 << 14)]]]
                            gap[k : k + (1 << 14)] = (np.maximum(u, v) - np.minimum(u, v)).sum(axis=1, dtype=np.int64)
                        ok = gap <= most[p, q]
                        if ok.any():
                            found.append(np.sort(np.stack([rep[x[p[ok]]], rep[y[q[ok]]]]), axis=0))
            if found:
                # a pair may meet in many buckets: once per part here, once at all after the shuffle
                pairs = np.unique(np.concatenate(found, axis=1), axis=1)
                yield from _packed_rows(_place(pairs[0] ^ (pairs[1] << 20), parts), [pairs[0], pairs[1]])

    def once(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: dict[int, list[np.ndarray]] = {}
        for batch in batches:
            for part, body in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                a, b = (np.frombuffer(v, np.int64) for v in _unpack(body))
                found.setdefault(part, []).append(np.stack([a, b, np.ones(len(a), np.int64)]))
        for pairs in found.values():
            yield from (r.select([0, 1]) for r in _pair_rows(np.concatenate(pairs, axis=1)))

    places = told.mapInArrow(placed, "part long, kind int, body binary, doc_id long, rep long, c long, n long, bins binary")
    bodies = members.select("part", F.lit(1).alias("kind"), "body", *(F.lit(None).cast("long").alias(x) for x in ("doc_id", "rep", "c", "n")), F.lit(None).cast("binary").alias("bins"))
    rows = places.union(bodies).repartition(parts, "part").sortWithinPartitions("part", "kind")
    back = rows.mapInArrow(labelled, "part long, body binary").repartition(parts, "part").sortWithinPartitions("part")
    met = back.mapInArrow(compared, "a long, b long, spread long, body binary").select(F.col("a").alias("part"), "body")
    return met.repartition(parts, "part").mapInArrow(once, "a long, b long")


def _place(docs: np.ndarray, parts: int) -> np.ndarray:
    return (ts.mix(docs.astype(np.uint64) + _SEED) % np.uint64(parts)).astype(np.int64)


def _by_place(part: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    order = np.argsort(part, kind="stable")
    head = np.flatnonzero(np.append(True, np.diff(part[order]) != 0)) if len(part) else []
    for one in np.split(order, head[1:]) if len(part) else []:
        yield int(part[one[0]]), one


def _pair_rows(pairs: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Distinct columns (a, b, spread) as rows."""
    got = np.unique(pairs, axis=1)
    for k in range(0, got.shape[1], 1 << 16):
        a, b, spread = got[:, k : k + (1 << 16)]
        yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b), pa.array(spread), pa.nulls(len(a), pa.binary())], names=["a", "b", "spread", "body"])


def _packed_rows(part: np.ndarray, columns: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
    for p, one in _by_place(part):
        for k in range(0, len(one), 1 << 16):
            at = one[k : k + (1 << 16)]
            yield pa.RecordBatch.from_arrays([pa.array([p], pa.int64()), pa.nulls(1, pa.int64()), pa.nulls(1, pa.int64()), pa.array([_pack([x[at] for x in columns])], pa.binary())], names=["a", "b", "spread", "body"])


def _feature_rows(ids, n, k1, k2, bins, sketch: bool) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([ids.cast(pa.int64()), pa.array(n, pa.int64()), pa.array(k1, pa.int64()), pa.array(k2, pa.int64()), pa.array(bins, pa.binary()), pa.array([sketch] * len(n), pa.bool_())], names=["doc_id", "n", "k1", "k2", "bins", "sketch"])


def _dealt(have: list[tuple], ids: np.ndarray, sizes: np.ndarray, parts: int) -> Iterator[pa.RecordBatch]:
    """Entries by the part of their signature: 32 more bits of it, the set's place and its role."""
    sig, own, probes = (np.concatenate(x) for x in zip(*have))
    part = (sig % np.uint64(parts)).astype(np.int64)
    order = np.argsort(part, kind="stable")
    short, own, probes = (ts.mix(sig[order]) >> np.uint64(32)).astype(np.uint32), own[order], probes[order]
    bounds = np.searchsorted(part[order], np.arange(parts + 1))
    names, rows = [], []
    for p in np.flatnonzero(np.diff(bounds)).tolist():
        a, b = bounds[p], bounds[p + 1]
        used, local = np.unique(own[a:b], return_inverse=True)
        names.append(p)
        rows.append(_pack([short[a:b], ((local.astype(np.uint32) << np.uint32(1)) | probes[a:b].astype(np.uint32)), ids[used], sizes[used]]))
        if len(rows) == 128:
            yield pa.RecordBatch.from_arrays([pa.array(names, pa.int64()), pa.array(rows, pa.binary())], names=["part", "body"])
            names, rows = [], []
    if rows:
        yield pa.RecordBatch.from_arrays([pa.array(names, pa.int64()), pa.array(rows, pa.binary())], names=["part", "body"])


def _undealt(body: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    short, local, ids, sizes = _unpack(body)
    local = np.frombuffer(local, np.uint32)
    at = local >> np.uint32(1)
    return np.frombuffer(short, np.uint32), np.frombuffer(ids, np.int64)[at], np.frombuffer(sizes, np.uint32).astype(np.int64)[at], (local & np.uint32(1)) == 1
