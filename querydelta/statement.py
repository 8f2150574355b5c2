"""The statements that define and manage watches.

    WATCH name [KEY (a, b)] [KINDS (I, D, U)]
      REFRESH {ON COMMIT | ON REQUEST | EVERY n {SECONDS | MINUTES | HOURS | DAYS} FROM 'timestamp'}
      [PER TRANSACTION | BATCHED] [INTO {TABLE | QUEUE} 'path'] AS select ...
    CHANGE WATCH name {PAUSE | RESUME | RETIRE | REVIVE | SET attribute = value}
    REQUIRE [STRICTLY] INCREASING column [WITHIN column] ON table
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from querydelta.model import Increasing

_UNIT = {"SECONDS": 1, "MINUTES": 60, "HOURS": 3600, "DAYS": 86400}


@dataclass
class WatchSpec:
    name: str
    query: str
    key: tuple[str, ...] = ()
    kinds: tuple[str, ...] = ("I", "D", "U")
    refresh: str = "request"  # commit, request, every
    every: int = 0  # seconds
    start: str = ""
    mode: str = "batched"  # or transactional
    sink: tuple[str, str] | None = None  # (table | queue, path)
    status: str = "ACTIVE"  # PAUSED, RETIRED
    last: int = 0
    extra: dict = field(default_factory=dict)


@dataclass(frozen=True)
class Change:
    name: str
    action: str
    attribute: str = ""
    value: str = ""


@dataclass(frozen=True)
class Require:
    table: str
    rule: Increasing


def _names(text: str | None) -> tuple[str, ...]:
    return tuple(x.strip() for x in text.split(",")) if text else ()


_WATCH = re.compile(
    r"\s*WATCH\s+(?P<name>\w+)(?:\s+KEY\s*\((?P<key>[^)]*)\))?(?:\s+KINDS\s*\((?P<kinds>[^)]*)\))?\s+REFRESH\s+"
    r"(?:ON\s+(?P<on>COMMIT|REQUEST)|EVERY\s+(?P<n>\d+)\s+(?P<unit>SECONDS|MINUTES|HOURS|DAYS)\s+FROM\s+'(?P<start>[^']*)')"
    r"(?:\s+(?P<mode>PER\s+TRANSACTION|BATCHED))?(?:\s+INTO\s+(?P<sink>TABLE|QUEUE)\s+'(?P<path>[^']*)')?\s+AS\s+(?P<query>.*\S)\s*",
    re.I | re.S,
)
_CHANGE = re.compile(r"\s*CHANGE\s+WATCH\s+(\w+)\s+(?:(PAUSE|RESUME|RETIRE|REVIVE)|SET\s+(\w+)\s*=\s*(.*\S))\s*", re.I | re.S)
_REQUIRE = re.compile(r"\s*REQUIRE\s+(STRICTLY\s+)?INCREASING\s+(\w+)(?:\s+WITHIN\s+(\w+))?\s+ON\s+(\w+)\s*", re.I)


def parse(text: str) -> WatchSpec | Change | Require:
    if m := _WATCH.fullmatch(text):
        kinds = tuple(k.upper() for k in _names(m["kinds"])) or ("I", "D", "U")
        if bad := set(kinds) - {"I", "D", "U"}:
            raise ValueError(f"unknown kinds {sorted(bad)}")
        key = _names(m["key"])
        if "U" in kinds and m["kinds"] and not key:
            raise ValueError("update rows need a key")
        return WatchSpec(
            m["name"], m["query"], key, kinds, "every" if m["n"] else m["on"].lower(), int(m["n"] or 0) * _UNIT.get((m["unit"] or "").upper(), 0), m["start"] or "",
            "transactional" if (m["mode"] or "").upper().startswith("PER") else "batched", (m["sink"].lower(), m["path"]) if m["sink"] else None,
        )
    if m := _CHANGE.fullmatch(text):
        return Change(m[1], (m[2] or "SET").upper(), m[3] or "", (m[4] or "").strip("'"))
    if m := _REQUIRE.fullmatch(text):
        return Require(m[4], Increasing(m[2], (m[3],) if m[3] else (), bool(m[1])))
    raise ValueError(f"not a watch statement: {text.strip()[:80]!r}")
