"""Secret scans by one deterministic automaton of all rules.

The rules' search automaton reads every text once, byte by byte, and tells for each rule where matches
end. Only texts in which a rule's match ends are looked at again for that rule: its own anchored
automaton finds leftmost matches, each as long as it goes, without overlap.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .automaton import Automaton, compile_rules, states_along
from .common import flat, given_back, steps


@dataclass(frozen=True)
class Rule:
    """A match is dropped if it, or the value that it assigns, has fewer than `least` bytes.

    Lengths are checked afterwards rather than counted by states, so that the joint automaton stays small.
    """

    kind: str
    pattern: str
    least: int = 0
    of_value: bool = False


#: The base rules, in the order in which kinds are listed.
BASE = (
    Rule("assign", r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?[A-Za-z0-9+/_.=-]+""", 8, True),
    Rule("access", r"AKIA[A-Z0-9]+", 16),
    Rule("hex", r"[0-9a-f]{32,}"),
)
#: Public token formats that are looked for besides.
MORE = (
    Rule("forge", r"gh[pousr]_[A-Za-z0-9]+", 24),
    Rule("chat", r"xox[abprs]-[A-Za-z0-9-]+", 15),
    Rule("pem", r"-----BEGIN\x20([A-Z]+\x20)*PRIVATE\x20KEY-----"),
)
RULES = BASE + MORE


def _length(rule: Rule, part: bytes) -> int:
    """Bytes of the match, or of what it assigns: all behind the first : or =, the blanks and the quote."""
    if not rule.of_value:
        return len(part)
    sign = min(k for k in (part.find(b":"), part.find(b"=")) if k >= 0)
    rest = part[sign + 1 :].lstrip(b" ")
    return len(rest) - rest.startswith((b'"', b"'"))


class Finder:
    """Leftmost matches of one rule, by its anchored automaton."""

    def __init__(self, rule: Rule):
        auto: Automaton = compile_rules([rule.pattern], search=False)
        self.rule, self.dead = rule, auto.dead
        self.moves = [[int(s) for s in row[auto.classes]] for row in auto.table]
        self.accepts = [bool(a) for a in auto.accepts]
        self.first = np.array([m != auto.dead for m in self.moves[0]])

    def spans(self, data: np.ndarray, ends: np.ndarray) -> Iterator[tuple[int, int]]:
        """`ends`: where matches end, from the search automaton (exclusive)."""
        raw, pos, k = data.tobytes(), 0, 0
        while k < len(ends):
            e = int(ends[k])
            found = None
            if e > pos:
                for s in (np.flatnonzero(self.first[data[pos:e]]) + pos).tolist():
                    if (stop := self._longest(raw, s)) > s:
                        found = (s, stop)
                        break
            if found:
                pos = found[1]
                if _length(self.rule, raw[found[0] : pos]) >= self.rule.least:
                    yield found
            k = max(k + 1, int(np.searchsorted(ends, pos, "right")))

    def _longest(self, raw: bytes, s: int) -> int:
        state, best = 0, s
        for i in range(s, len(raw)):
            state = self.moves[state][raw[i]]
            if state == self.dead:
                break
            if self.accepts[state]:
                best = i + 1
        return best


def scan(docs: DataFrame, rules: tuple[Rule, ...] = RULES, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: the id and `found`, an array of (kind, start, end) by start and then rule order.

    Positions are code points, the end exclusive. Null texts count as empty; empty texts find nothing.
    Ids may be null or repeat; further columns are not read; an empty table gives an empty result.
    """
    search = compile_rules([r.pattern for r in rules], search=True)
    order = {r.kind: k for k, r in enumerate(rules)}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        finders = [Finder(r) for r in rules]
        for batch in steps(batches, text_col, 1 << 20):
            data, at = flat(batch.column(1))
            got = search.accepts[states_along(search, data, at)]
            hits = np.flatnonzero(got)
            of = np.searchsorted(at, hits, "right") - 1
            found: list[list] = [[] for _ in range(batch.num_rows)]
            for row in np.unique(of).tolist():
                begin = int(at[row])
                mine = hits[of == row] if len(hits) < 5000 else hits[np.searchsorted(of, row) : np.searchsorted(of, row, "right")]
                part = data[begin : at[row + 1]]
                points = np.concatenate([[0], np.cumsum((part & 0xC0) != 0x80)])
                spans = []
                for k, finder in enumerate(finders):
                    if len(ends := mine[got[mine] >> k & 1 == 1] - begin + 1):
                        spans += [(int(points[s]), k, int(points[e])) for s, e in finder.spans(part, ends)]
                found[row] = [{"kind": rules[k].kind, "start": s, "end": e} for s, k, e in sorted(spans)]
            kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, kind)], names=[id_col, "found"])

    assert len(order) == len(rules), "kinds must differ"
    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(id_col, docs[text_col].cast("string").alias(text_col)).mapInArrow(lambda b: given_back(run(b)), f"`{id_col}` {kind}, found array<struct<kind:string,start:bigint,end:bigint>>")


def op6_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    from pyspark.sql import functions as F

    found = scan(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    of = lambda kinds: F.filter("found", lambda x: x["kind"].isin(*kinds))
    said = lambda spans: F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))), ",")
    counts = [F.size(of([r.kind])).cast("long").alias(f"n_{r.kind}") for r in RULES]
    return found.select("doc_id", *counts, F.sha2(said(of([r.kind for r in BASE])), 256).alias("base_sha256"), said(F.col("found")).alias("spans"))


def brute_force(text: str | None, base_only: bool = False) -> list[tuple[str, int, int]]:
    """The same spans by Python's regular expressions, for tests."""
    import re

    out = []
    for k, rule in enumerate(BASE if base_only else RULES):
        for m in re.finditer(rule.pattern, text or "", re.ASCII):
            if _length(rule, m[0].encode()) >= rule.least:
                out.append((m.start(), k, m.end()))
    return [(RULES[k].kind, s, e) for s, k, e in sorted(out)]


def digest(spans: list[tuple[str, int, int]]) -> str:
    return hashlib.sha256(",".join(f"{k}:{s}:{e}" for k, s, e in spans).encode()).hexdigest()
