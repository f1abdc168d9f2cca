"""URL filters: host and path rules by longest match, and a bit-parallel wildcard automaton for the rest.

The globs (`*`: any run, `?`: one character, anchored at both ends) are packed into one Shift-And automaton of as
many 64-bit words as they need: one bit a pattern character, a self-loop where a `*` follows it, a carry from word
to word. All patterns run at once over each canonical URL (host in lower case, path and query; no scheme, no
fragment), a batch of URLs abreast.

Edge cases: a null url, or one without `://`, has empty host, path and canonical form; a very long url is run on its
own; repeated rows are judged alike; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from kgraph.llm.common import by_batches, table

#: Fixed values: (verdict, host, path).
RULES = [("allow", "com", "/"), ("block", "example.com", "/en/"), ("allow", "www.example.com", "/en/"), ("block", "net", "/es/"), ("block", "net", "/fr/")]
#: Default globs for what no rule fits; a URL that fits a block glob and no allow glob is blocked.
BLOCK_GLOBS = ["*casino*", "*free-pills*", "*.xxx/*", "*/ads/*", "*/tracker/*", "*utm_source=*", "m.*.org/*", "*/??/*0000"]
ALLOW_GLOBS = ["www.*/en/*", "blog.*/de/*"]
PARTS = r"(?s)^.*?://([^/?#]*)([^?#]*)(\?[^#]*)?"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: URL characters that one step block may hold: bounds the matrix of a batch.
CELLS = 1 << 21


class Globs:
    """Patterns packed into one automaton; `matched` gives a boolean matrix URLs x patterns."""

    def __init__(self, patterns: list[str]):
        self.patterns = patterns
        self.ids: dict[int, int] = {}
        chars, anys, first, loose, loops, ends = [], [], [], [], [], {}
        self.always, self.only_empty = [], []
        for k, glob in enumerate(patterns):
            body = glob.replace("*", "")
            if not body:
                (self.always if glob else self.only_empty).append(k)
                continue
            at, floating = len(chars), glob.startswith("*")
            for x in glob:
                if x == "*":
                    if len(chars) > at:
                        loops.append(len(chars) - 1)
                    continue
                if len(chars) == at:
                    first.append(at)
                    if floating:
                        loose.append(at)
                anys.append(x == "?")
                chars.append(0 if x == "?" else self.ids.setdefault(ord(x), len(self.ids) + 1))
            ends[k] = len(chars) - 1
        self.words = max(1, -(-len(chars) // 64))
        self.step = np.zeros((len(self.ids) + 1, self.words), np.uint64)  # row 0: characters of no pattern
        for bit, (c, any_) in enumerate(zip(chars, anys)):
            self._set(self.step if any_ else self.step[c : c + 1], bit)
        self.begin, self.floating, self.inside, self.loop = (np.zeros((1, self.words), np.uint64) for _ in range(4))
        for to, bits in ((self.begin, first), (self.floating, loose), (self.loop, loops)):
            for bit in bits:
                self._set(to, bit)
        self.inside = ~self.begin
        self.ends = ends
        self.codes = np.array(sorted(self.ids), np.uint32)
        self.of_code = np.array([self.ids[c] for c in sorted(self.ids)], np.intp)

    @staticmethod
    def _set(rows: np.ndarray, bit: int) -> None:
        rows[:, bit // 64] |= np.uint64(1 << bit % 64)

    def _symbols(self, url: str) -> np.ndarray:
        points = np.frombuffer(url.encode("utf-32-le", "surrogatepass"), np.uint32)
        if not len(self.codes):
            return np.zeros(len(points), np.intp)
        at = np.minimum(np.searchsorted(self.codes, points), len(self.codes) - 1)
        return np.where(self.codes[at] == points, self.of_code[at], 0)

    def _run(self, urls: list[str]) -> np.ndarray:
        """The states after the last character; urls: longest first."""
        lengths = np.array([len(u) for u in urls])
        symbols = np.zeros((len(urls), int(lengths[0]) if len(urls) else 0), np.intp)
        for row, u in zip(symbols, urls):
            row[: len(u)] = self._symbols(u)
        state = np.zeros((len(urls), self.words), np.uint64)
        one, top = np.uint64(1), np.uint64(63)
        for t in range(symbols.shape[1]):
            n = int(np.searchsorted(-lengths, -t, side="left"))  # urls longer than t
            d = state[:n]
            moved = d << one
            moved[:, 1:] |= d[:, :-1] >> top
            moved = (moved & self.inside) | (self.begin if t == 0 else self.floating)
            state[:n] = (moved & self.step[symbols[:n, t]]) | (d & self.loop)
        return state

    def matched(self, urls: list[str]) -> np.ndarray:
        out = np.zeros((len(urls), len(self.patterns)), bool)
        order = sorted(range(len(urls)), key=lambda i: -len(urls[i]))
        while order:
            n = max(1, CELLS // max(1, len(urls[order[0]])))
            part, order = order[:n], order[n:]
            state = self._run([urls[i] for i in part])
            for k, bit in self.ends.items():
                out[part, k] = (state[:, bit // 64] >> np.uint64(bit % 64)) & np.uint64(1) != 0
        out[:, self.always] = True
        for k in self.only_empty:
            out[:, k] = [not u for u in urls]
        return out


def canonical(url: Column) -> tuple[Column, Column, Column]:
    """Host, path and the form that the automaton reads."""
    value = F.coalesce(url, F.lit(""))
    host = F.translate(F.regexp_extract(value, PARTS, 1), UPPER, LOWER)
    path = F.regexp_extract(value, PARTS, 2)
    return host, path, F.concat(host, path, F.regexp_extract(value, PARTS, 3))


def _longest(rules: list[tuple[str, str, str]]) -> list[tuple[str, str, str]]:
    return sorted(rules, key=lambda r: (-len(r[1] + r[2]), r))


def rule_of(host: Column, path: Column, rules: list[tuple[str, str, str]], what: int | None = None) -> Column:
    """The text of the longest rule that fits, or its verdict (what=0); null if none fits."""
    found = F.lit(None).cast("string")
    for r in reversed(_longest(rules)):
        fits = ((host == r[1]) | host.endswith("." + r[1])) & path.startswith(r[2])
        found = F.when(fits, F.lit(r[1] + r[2] if what is None else r[what])).otherwise(found)
    return found


def judged(pages: DataFrame, key: str, url: str, rules=RULES, block=BLOCK_GLOBS, allow=ALLOW_GLOBS) -> DataFrame:
    """(key, host, path, rule, verdict, globs): globs lists the patterns that the URL fits."""
    host, path, whole = canonical(F.col(url))
    parts = pages.select(F.col(key).alias("key"), host.alias("host"), path.alias("path"), whole.alias("whole"))
    kind = dict(parts.dtypes)["key"]
    patterns, stops = [*block, *allow], len(block)

    def make():
        automaton = Globs(patterns)

        def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
            hit = automaton.matched(batch.column("whole").to_pylist())
            bad = hit[:, :stops].any(axis=1) & ~hit[:, stops:].any(axis=1)
            globs = pa.array([[patterns[k] for k in np.flatnonzero(row)] for row in hit], pa.list_(pa.string()))
            return pa.RecordBatch.from_arrays([batch.column("key"), batch.column("host"), batch.column("path"), pa.array(np.where(bad, "block", "allow"), pa.string()), globs], ["key", "host", "path", "own", "globs"])

        return kernel

    got = by_batches(parts, f"key {kind}, host string, path string, own string, globs array<string>", make)
    h, p = F.col("host"), F.col("path")
    return got.select(F.col("key").alias(key), "host", "path", rule_of(h, p, rules).alias("rule"), F.coalesce(rule_of(h, p, rules, 0), F.col("own")).alias("verdict"), "globs")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judged(table(spark, sf_dir, "pages").select("page_id", "url"), "page_id", "url").select("page_id", "host", "path", "rule", "verdict")


def _like(glob: str) -> str:
    quoted = "".join("\\" + c if c in "%_\\" else c for c in glob)
    return "whole LIKE '" + quoted.replace("*", "%").replace("?", "_").replace("'", "''") + "' ESCAPE '\\'"


def _case(what: int | None) -> str:
    tests = [f"WHEN (host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}') THEN '{h + p if what is None else v}'" for v, h, p in _longest(RULES)]
    return "CASE " + " ".join(tests) + " END"


ORACLE = rf"""
WITH parts AS (
  SELECT page_id, translate(regexp_extract(u, '{PARTS}', 1), '{UPPER}', '{LOWER}') AS host, regexp_extract(u, '{PARTS}', 2) AS path, regexp_extract(u, '{PARTS}', 3) AS query
  FROM (SELECT page_id, coalesce(url, '') AS u FROM pages)
), whole AS (SELECT page_id, host, path, host || path || query AS whole FROM parts)
SELECT page_id, host, path, {_case(None)} AS rule,
  coalesce({_case(0)}, CASE WHEN ({" OR ".join(map(_like, BLOCK_GLOBS))}) AND NOT ({" OR ".join(map(_like, ALLOW_GLOBS))}) THEN 'block' ELSE 'allow' END) AS verdict
FROM whole
"""
