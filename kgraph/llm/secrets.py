"""Secret scans with multipart credential linking.

Strong spans (assignments, access identifiers, hex runs) are always reported. Weak candidates (named identifiers,
high-entropy tokens of any length, endpoints) are reported only when their complements lie in the same scope, however far
apart: an identifier needs a secret, a secret needs an identifier or a service endpoint, an endpoint needs both.
A user and a password inside an endpoint are an identifier and a secret that complete each other.
Scopes are paragraphs (text between blank lines); the join of the parts' intervals is a sorted search for the
nearest complement within a scope, so a text of n parts costs n log n. `linked` can also hold parts to a reach, if asked to.

Edge cases: a null text counts as empty and has no spans; repeated rows are scanned alike; texts are scanned
whole, however long; positions are code points, ends exclusive.
"""

from __future__ import annotations

import hashlib
import math
import re
from bisect import bisect_left, bisect_right
from collections import Counter
from collections.abc import Callable

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kgraph.llm.common import by_batches, table, unused

# The base patterns, the least lengths, the order of kinds.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]{14,}")
HEX = re.compile(r"[0-9a-f]{16,}")
ASSIGN_LEAST = 12
KINDS = ("assign", "access", "hex", "ident", "token", "endpoint")
NAMES = ("password", "passwd", "secret", "token", "apikey", "api_key")
# Weak candidates.
IDENT = re.compile(r"""\b(?:client|user|account|app|key)_?(?:id|name)["']?\x20*[:=]\x20*["']?[A-Za-z0-9._@+-]{4,}""", re.I | re.A)
IDENT_NAMES = ("clientid", "client_id", "userid", "user_id", "username", "user_name", "accountid", "account_id", "appid", "app_id", "keyid", "key_id", "keyname", "key_name")
TOKEN = re.compile(r"(?<![A-Za-z0-9+/=_-])[A-Za-z0-9+/=_-]{20,}(?![A-Za-z0-9+/=_-])")
ENDPOINT = re.compile(r"(?:https?|postgres(?:ql)?|mysql|mongodb|redis|amqp|s3|ftp)://[^\s\"'<>]+")
#: User and password, or a token alone, before the host of an endpoint.
USERINFO = re.compile(r"://(?:([^\s/?#:\"'<>]*):)?([^\s/?#\"'<>]+)@")
SCOPE = re.compile(r"\n[\x20\t\r]*\n")
ENTROPY = 3.5

Span = tuple[int, int, int]  # start, kind, end


def strong(text: str) -> list[Span]:
    """The base spans, by start and kind. Cheap tests for substrings come before the patterns."""
    found: list[Span] = []
    low = text.lower()
    if any(n in low for n in NAMES):
        found += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= ASSIGN_LEAST]
    if "AKIA" in text:
        found += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text)]
    found += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(found)


def entropy(token: str) -> float:
    n = len(token)
    return -sum(c / n * math.log2(c / n) for c in Counter(token).values())


def _dense(token: str) -> bool:
    return bool(re.search("[0-9]", token) and re.search("[A-Z]", token) and re.search("[a-z]", token)) and entropy(token) >= ENTROPY


def _weak_tokens(text: str) -> list[Span]:
    return [(m.start(), 4, m.end()) for m in TOKEN.finditer(text) if _dense(m[0])]


def _logins(text: str, ends: list[Span]) -> tuple[list[Span], list[Span]]:
    """Users and secrets that stand inside endpoints."""
    users: list[Span] = []
    keys: list[Span] = []
    for s, _, e in ends:
        m = USERINFO.match(text, text.index("://", s), e)
        if m and (m[1] is not None or TOKEN.fullmatch(m[2]) and _dense(m[2])):
            keys.append((m.start(2), 4, m.end(2)))
            if m[1]:
                users.append((m.start(1), 3, m.end(1)))
    return users, keys


class _Near:
    """Tells whether one of some spans lies within `reach` of another (None: anywhere), in its scope: one bisection a question.

    Per scope it holds the starts and, for each prefix of them, the span that ends last and the one that does so without it.
    """

    def __init__(self, spans: list[Span], scope_of: Callable[[int], int], reach: int | None = None):
        self.scope_of, self.reach = scope_of, math.inf if reach is None else reach
        self.scopes: dict[int, tuple[list[int], list[tuple[Span, Span | None]]]] = {}
        for span in sorted(spans):
            starts, last = self.scopes.setdefault(scope_of(span[0]), ([], []))
            first, second = last[-1] if last else (span, None)
            if last:
                first, second = (span, first) if span[2] > first[2] else (first, span if second is None or span[2] > second[2] else second)
            starts.append(span[0])
            last.append((first, second))

    def to(self, span: Span) -> bool:
        starts, last = self.scopes.get(self.scope_of(span[0]), ([], []))
        k = bisect_right(starts, span[2] + self.reach)
        return any(other is not None and other != span and other[2] >= span[0] - self.reach for other in (last[k - 1] if k else ()))


def _joined(spans: list[Span]) -> tuple[list[int], list[int]]:
    """Starts and ends of the disjoint runs that spans cover."""
    starts: list[int] = []
    ends: list[int] = []
    for s, _, e in sorted(spans):
        if ends and s < ends[-1]:
            ends[-1] = max(ends[-1], e)
        else:
            starts.append(s)
            ends.append(e)
    return starts, ends


def linked(text: str, base: list[Span], reach: int | None = None) -> list[Span]:
    """The weak spans whose complements are within `reach` in their scope; None: anywhere in it."""
    low = text.lower()
    idents = [(m.start(), 3, m.end()) for m in IDENT.finditer(text)] if any(n in low for n in IDENT_NAMES) else []
    ends = [(m.start(), 5, m.end()) for m in ENDPOINT.finditer(text)] if "://" in text else []
    named = [s for s in base if s[1] == 1]
    services = [s for s in ends if not text.startswith("http", s[0])]
    users, keys = _logins(text, ends)
    if not idents and not named and not services and not keys:
        return []
    starts, ends_of = _joined([*base, *ends])
    free = lambda x: (k := bisect_left(starts, x[2])) == 0 or ends_of[k - 1] <= x[0]
    weak = [t for t in _weak_tokens(text) if free(t)]
    cuts = [m.start() for m in SCOPE.finditer(text)]
    scope_of = lambda at: bisect_left(cuts, at)
    known = _Near([*idents, *users, *named, *services], scope_of, reach)
    weak = [t for t in weak if known.to(t)]
    held = _Near([*[s for s in base if s[1] in (0, 2)], *weak, *keys], scope_of, reach)
    idents = [i for i in idents if held.to(i)]
    known = _Near([*idents, *users, *named], scope_of, reach)
    ends = [x for x in ends if held.to(x) and known.to(x)]
    starts, ends_of = _joined(base)
    bare = lambda x: (k := bisect_right(starts, x[0])) == 0 or ends_of[k - 1] < x[2]
    return sorted({*weak, *idents, *users, *filter(bare, keys), *ends})


def spans_of(text: str) -> tuple[list[Span], list[Span]]:
    base = strong(text)
    return base, linked(text, base)


def listed(spans: list[Span]) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in sorted(spans))


def masked(text: str | None) -> str | None:
    """The text with secrets (all kinds but endpoints) replaced by a mark; overlapping spans are one."""
    if not text:
        return text
    base, weak = spans_of(text)
    out, at = [], 0
    for s, k, e in sorted([*base, *weak]):
        if k == 5 or e <= at:
            continue
        if s >= at:
            out += [text[at:s], "[SECRET]"]
        at = e
    return "".join([*out, text[at:]]) if out else text


def found(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, spans): spans is an array of (kind, start, end, weak)."""
    rows = docs.select(F.col(key).alias("key"), F.col(text).alias("text"))
    kind = dict(rows.dtypes)["key"]
    span = pa.struct([("kind", pa.string()), ("start", pa.int32()), ("end", pa.int32()), ("weak", pa.bool_())])

    def make():
        def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
            out = []
            for t in batch.column("text").to_pylist():
                base, weak = spans_of(t or "")
                out.append([{"kind": KINDS[k], "start": s, "end": e, "weak": k > 2} for s, k, e in sorted([*base, *weak])])
            return pa.RecordBatch.from_arrays([batch.column("key"), pa.array(out, pa.list_(span))], ["key", "spans"])

        return kernel

    return by_batches(rows, f"key {kind}, spans array<struct<kind:string,start:int,end:int,weak:boolean>>", make, "text").withColumnRenamed("key", key)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = found(table(spark, sf_dir, "documents"))
    count = lambda kind: F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("bigint")
    text = lambda spans: F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")
    return got.select(
        "doc_id", count("assign").alias("n_assign"), count("access").alias("n_access"), count("hex").alias("n_hex"),
        F.sha2(text(F.filter("spans", lambda s: ~s["weak"])), 256).alias("base_sha256"), text(F.col("spans")).alias("spans"),
    )


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents with their secrets masked; n_chars follows the text where it did so before."""

    @F.pandas_udf("string")
    def mask(texts: pd.Series) -> pd.Series:
        return texts.map(masked, na_action="ignore")

    own = unused(docs.columns, "__masked")
    out = docs.withColumn(own, mask("text"))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.col("n_chars") == F.length("text"), F.length(own).cast("bigint")).otherwise(F.col("n_chars")))
    return out.withColumn("text", F.col(own)).select(*docs.columns)


def base_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The numbers of base spans alone, which SQL can say: it has no positions of matches."""
    return query(spark, sf_dir).select("doc_id", "n_assign", "n_access", "n_hex")


def _either_case(word: str) -> str:
    return "".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in word)


_NAMES = "|".join(_either_case(n).replace("_", "_?") for n in NAMES if n != "apikey")
BASE_ORACLE = rf"""
SELECT doc_id, CAST(len(list_filter(regexp_extract_all(t, '({_NAMES})["'']? *[:=] *["'']?([A-Za-z0-9+/_.=-]+)', 2), lambda x: length(x) >= {ASSIGN_LEAST})) AS BIGINT) AS n_assign,
  CAST(len(list_filter(regexp_extract_all(t, 'AKIA[A-Z0-9]+'), lambda x: length(x) >= 18)) AS BIGINT) AS n_access, CAST(len(list_filter(regexp_extract_all(t, '[0-9a-f]+'), lambda x: length(x) >= 16)) AS BIGINT) AS n_hex
FROM (SELECT doc_id, coalesce(text, '') AS t FROM documents)
"""


def digest(spans: list[Span]) -> str:
    return hashlib.sha256(listed(spans).encode()).hexdigest()
