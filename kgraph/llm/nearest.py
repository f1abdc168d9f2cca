"""Approximate nearest neighbours by inner product: an inverted-list index scanned with adaptive dimensions.

Vectors get one more component so that the largest inner product is the least distance (norms level out at the
table's largest). Lists come from k-means on a bounded sample, a tenth of the rows at most; every row is indexed, and
every answer comes out of a probed list: the sample makes centres and settings, and no query is measured against it.

The scan turns all vectors by one random orthogonal matrix and reads them in blocks of columns. Of a distance that is
turned at random, the share that lies in the first columns is Beta distributed; after each block a candidate goes whose
partial distance is above what all but MISS of the candidates at the query's bound would show. While many pairs are
alive a block is one matrix product, later ones are gathered pair by pair. What is left is measured exactly, in
double precision on the original vectors.

A query first visits its nearest lists, where its bound starts without limit and tightens list by list; then, with the
bound that these gave, the other lists that it probes. How many it probes is set when the index is fitted: the fewest
that reach RECALL on trial queries. A query left with fewer than k answers visits all lists.

Lists lie on shelves of about equal size, a large list on several; a task holds one shelf and lets queries stream
past, so memory is bounded whatever the number of queries, and a query travels once a shelf, with the numbers of its lists.
Copies of a vector beyond the k + 1 of least id can't be among anybody's answers and are not shelved, and queries that are
copies of each other are asked once.

Edge cases: vectors that are null, zero, of another length than most, or hold null or non-finite components take no
part, neither as queries nor as candidates; rows of one id count as one (the vector of least digest); equal scores go to the
smaller id; a table of fewer rows than k + 1 gives all candidates; an empty one gives nothing.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from kgraph.llm.common import by_batches, forget, keep, table

K = 20
#: The documented bounds of the sample that the index is fitted on (the last one where a tenth of the rows is less), and of the lists it makes.
SAMPLE, SHARE, LEAST = 65_536, 10, 128
MOST_LISTS = 4_096
RECALL, TRIALS = 0.96, 1_024
#: Columns of a block, and the chance at which one test may drop a candidate that lies at the bound.
BLOCK, MISS = 16, 0.004
#: Rows of a shelf at most; rows and queries that are measured at once; the share of live pairs from which blocks are products.
SHELF, ROWS, ASKED, DENSE = 131_072, 4_096, 512, 0.25
#: The part of its lists that a query visits first.
FIRST = 0.125


# ---- reading ----------------------------------------------------------------------------


def usable(source: DataFrame, whole: bool) -> DataFrame:
    """(id, d, norm, print[, v]) of the rows (id, v) that can take part: length, squared norm, digest, and the components as bytes."""
    kind = np.float32 if dict(source.dtypes)["v"] == "array<float>" else np.float64
    rows = source if kind == np.float32 else source.withColumn("v", F.col("v").cast("array<double>"))

    def make():
        def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
            lists = batch.column("v")
            size = pc.fill_null(pc.list_value_length(lists), 0).to_numpy()
            flat = lists.flatten()
            x = pc.fill_null(flat, float("nan")).to_numpy(zero_copy_only=False).astype(kind, copy=False)
            row = np.repeat(np.arange(len(size)), size)
            wide = x.astype(np.float64)
            count = lambda of: np.bincount(row[of], minlength=len(size))
            with np.errstate(over="ignore", invalid="ignore"):
                norm = np.bincount(row, weights=wide * wide, minlength=len(size))
            fine = (count(~np.isfinite(x)) == 0) & (count(x != 0) > 0) & np.isfinite(norm)
            x, size = np.ascontiguousarray(x[fine[row]]), size[fine]
            ends = np.concatenate([[0], np.cumsum(size)]) * x.itemsize
            held = x.view(np.uint8)
            data = held.tobytes()
            prints = [xxhash.xxh3_128_digest(data[a:b]) for a, b in zip(ends.tolist(), ends[1:].tolist())]
            cols = [batch.column("id").filter(pa.array(fine)), pa.array(size.astype(np.int32)), pa.array(norm[fine]), pa.array(prints, pa.binary())]
            if whole:
                cols.append(pa.Array.from_buffers(pa.binary(), len(size), [None, pa.py_buffer(ends.astype(np.int32).tobytes()), pa.py_buffer(data)]))
            return pa.RecordBatch.from_arrays(cols, ["id", "d", "norm", "print", "v"][: len(cols)])

        return kernel

    return by_batches(rows.select("id", "v"), "id bigint, d int, norm double, print binary" + (", v binary" if whole else ""), make)


@dataclass
class Rows:
    """The rows that take part, read anew wherever they are needed, and what is known of them without their vectors."""

    source: DataFrame
    marks: DataFrame
    d: int
    top: float
    n: int
    kind: type
    several: DataFrame | None
    copies: DataFrame | None
    tables: list[DataFrame] = field(default_factory=list)

    def chosen(self, rows: DataFrame) -> DataFrame:
        """Of rows (id, d, print, ...) those of the common length and of their id's own vector."""
        rows = rows.where(F.col("d") == self.d)
        if self.several is not None:
            own = self.several.select(F.col("id").alias("__id"), "own")
            rows = rows.join(own, F.col("id") == F.col("__id"), "left").where(F.col("own").isNull() | (F.col("own") == F.col("print"))).drop("__id", "own")
        return rows

    def vectors(self, where: Column | None = None) -> DataFrame:
        """(id, print, v)."""
        source = self.source if where is None else self.source.where(where)
        return self.chosen(usable(source, True)).select("id", "print", "v")

    def candidates(self) -> DataFrame:
        """(id, v) without the copies that can't be among any answers."""
        rows = self.vectors()
        if self.copies is not None:
            last = self.copies.select(F.col("print").alias("__p"), "last")
            rows = rows.join(last, F.col("print") == F.col("__p"), "left").where(F.col("last").isNull() | (F.col("id") <= F.col("last")))
        return rows.select("id", "v")


def read(vectors: DataFrame, key: str, vector: str, k: int) -> Rows | None:
    source = vectors.select(F.col(key).cast("bigint").alias("id"), F.col(vector).alias("v")).where(F.col("id").isNotNull() & F.col("v").isNotNull())
    kind = np.float32 if dict(source.dtypes)["v"] == "array<float>" else np.float64
    marks = keep(usable(source, False), "marks")
    common = marks.groupBy("d").agg(F.count(F.lit(1)).alias("n"), F.max("norm").alias("top")).orderBy(F.desc("n"), F.desc("d")).first()
    if common is None:
        return None
    same = marks.where(F.col("d") == common["d"])
    ids = same.groupBy("id").agg(F.min("print").alias("own"), F.max("print").alias("other"))
    n, mixed = ids.agg(F.count(F.lit(1)), F.count(F.when(F.col("own") != F.col("other"), 1))).first()
    out = Rows(source, marks, common["d"], common["top"] ** 0.5, n, kind, None, None, [marks])
    if mixed:
        out.several = keep(ids.where(F.col("own") != F.col("other")).select("id", "own"), "several")
    nth = F.row_number().over(Window.partitionBy("print").orderBy("id"))
    copies = keep(out.chosen(marks).select("print", "id").distinct().withColumn("nth", nth).where(F.col("nth") == k + 1).select("print", F.col("id").alias("last")), "copies")
    out.tables += [copies, *([out.several] if mixed else [])]
    if not copies.isEmpty():
        out.copies = copies
    return out


# ---- the index --------------------------------------------------------------------------


def _distances(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.maximum((a * a).sum(1)[:, None] - 2 * (a @ b.T) + (b * b).sum(1)[None, :], 0)


def _nearest(x: np.ndarray, centres: np.ndarray) -> np.ndarray:
    return np.concatenate([_distances(x[a : a + ROWS], centres).argmin(axis=1) for a in range(0, len(x), ROWS)] or [np.empty(0, np.intp)])


def _centres(x: np.ndarray, lists: int, turns: int = 6) -> np.ndarray:
    """k-means from a spread-out start."""
    picked = x[np.linspace(0, len(x) - 1, lists).astype(int)].copy()
    for _ in range(turns):
        own = _nearest(x, picked)
        order = np.argsort(own, kind="stable")
        n = np.bincount(own, minlength=lists)
        some = n > 0
        sums = np.add.reduceat(x[order].astype(np.float64), (np.cumsum(n) - n)[some], axis=0)
        picked[some] = (sums / n[some, None]).astype(picked.dtype)
    return picked


def share_limits(d: int) -> tuple[list[int], list[float]]:
    """Ends of the column blocks of d columns, and after each the largest partial distance that passes, for a bound of 1.

    The squares of a direction turned at random sum, over b of d columns, to a Beta(b / 2, (d - b) / 2) share.
    """
    ends = [*range(BLOCK, d - BLOCK // 2, BLOCK), d]
    limits = []
    for b in ends[:-1]:
        t = np.linspace(0, 1, 20_001)[1:-1]
        log = (b / 2 - 1) * np.log(t) + ((d - b) / 2 - 1) * np.log1p(-t)
        below = np.cumsum(np.exp(log - log.max()))
        limits.append(float(t[np.searchsorted(below / below[-1], 1 - MISS)]))
    return ends, [*limits, 1.0]


@dataclass
class Index:
    """What a fit leaves: of bounded size, sent to all tasks."""

    kind: type
    top: float
    turn: np.ndarray
    ends: list[int]
    limits: list[float]
    centres: np.ndarray
    probes: int
    first: int
    shelf: np.ndarray  # of each list the first shelf
    parts: np.ndarray  # and how many it lies on

    @property
    def shelves(self) -> int:
        return int((self.shelf + self.parts).max())

    def vectors(self, column: pa.Array) -> np.ndarray:
        return np.frombuffer(b"".join(column.to_pylist()), self.kind).reshape(len(column), -1)

    def placed(self, v: np.ndarray) -> np.ndarray:
        """Rows as candidates: with one more component."""
        wide = v.astype(np.float64)
        rest = np.sqrt(np.maximum(self.top**2 - (wide * wide).sum(axis=1), 0.0))
        return np.hstack([v, rest[:, None]]).astype(np.float32)

    def asked(self, v: np.ndarray) -> np.ndarray:
        """Rows as queries."""
        return np.hstack([v, np.zeros((len(v), 1))]).astype(np.float32)


def fitted(rows: Rows, k: int) -> Index:
    """Centres from the sample (the rows of least hash), the number of lists to probe, and the shelves."""
    size = min(SAMPLE, max(LEAST, rows.n // SHARE))
    hashes = rows.marks.where(F.col("d") == rows.d).select(F.xxhash64("id").alias("h")).distinct().orderBy("h").limit(size)
    upto = hashes.agg(F.max("h")).first()[0]
    got = rows.vectors(F.xxhash64("id") <= upto).dropDuplicates(["id"]).select("id", "v").limit(size).collect()
    v = np.frombuffer(b"".join(bytes(r["v"]) for r in sorted(got, key=lambda r: r["id"])), rows.kind).reshape(len(got), -1)
    v = v[np.random.default_rng(11).permutation(len(v))]
    d = rows.d + 1
    ends, limits = share_limits(d)
    turn = np.linalg.qr(np.random.default_rng(7).normal(size=(d, d)))[0].astype(np.float32)
    index = Index(rows.kind, rows.top, turn, ends, limits, np.empty((0, d), np.float32), 1, 1, np.zeros(1, int), np.ones(1, int))
    sample = index.placed(v)
    half = len(v) // 2
    lists = int(max(1, min(MOST_LISTS, (len(v) - half) // 6, round(rows.n**0.5))))
    index.centres = _centres(sample[half:], lists)
    own = _nearest(sample, index.centres)
    # rows that no centre was fitted on try it out; the k nearest of all rows are about as near as so many of theirs
    trial, like = index.asked(v[: min(half, TRIALS)]), max(1, round(k * half / rows.n))
    need = []
    for a in range(0, len(trial), 128):
        far = _distances(trial[a : a + 128], sample[:half])
        far[np.arange(len(far)), a + np.arange(len(far))] = np.inf
        near = np.argsort(far, axis=1)[:, : min(like, far.shape[1] - 1)]
        place = _distances(trial[a : a + 128], index.centres).argsort(axis=1).argsort(axis=1)
        need.append(np.take_along_axis(place, own[near], axis=1).ravel())
    ranks = np.sort(np.concatenate(need))
    sure = RECALL + (RECALL * (1 - RECALL) / max(1, len(ranks))) ** 0.5  # few trials: one standard error more
    probes = int(ranks[min(len(ranks) - 1, int(np.ceil(sure * len(ranks))))]) + 1 if len(ranks) else lists
    enough = int(np.ceil(4 * (k + 1) * lists / rows.n))  # lists that hold some times k rows
    index.probes, index.first = min(lists, max(probes, enough)), min(lists, max(enough, int(np.ceil(FIRST * probes))))
    expected = np.bincount(own, minlength=lists) * (rows.n / max(1, len(own)))
    most = max(256, min(SHELF, int(rows.n / (2 * rows.source.sparkSession.sparkContext.defaultParallelism)) + 1))
    shelf, parts, at, held = np.zeros(lists, int), np.ones(lists, int), 0, 0.0
    for i, x in enumerate(expected.tolist()):
        if held and held + x > most:
            at, held = at + 1, 0.0
        shelf[i] = at
        if x > most:
            parts[i] = int(np.ceil(x / most))
            at, held = at + parts[i], 0.0
        else:
            held += max(x, 1.0)
    index.shelf, index.parts = shelf, parts
    return index


# ---- the scan ---------------------------------------------------------------------------

SHELVED = "shelf int, kind int, list int, id bigint, v binary, lists binary, least double"


def shelved(rows: DataFrame, index: Index) -> DataFrame:
    """Candidates (id, v) with their list and shelf."""
    sent = rows.sparkSession.sparkContext.broadcast(index)

    def make():
        held = sent.value

        def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
            own = _nearest(held.placed(held.vectors(batch.column("v"))), held.centres)
            part = (batch.column("id").to_numpy().astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(33)).astype(np.int64) % held.parts[own]
            n = len(own)
            cols = [pa.array((held.shelf[own] + part).astype(np.int32)), pa.array(np.zeros(n, np.int32)), pa.array(own.astype(np.int32)), batch.column("id"), batch.column("v"), pa.nulls(n, pa.binary()), pa.nulls(n, pa.float64())]
            return pa.RecordBatch.from_arrays(cols, ["shelf", "kind", "list", "id", "v", "lists", "least"])

        return kernel

    return by_batches(rows, SHELVED, make)


def asked(queries: DataFrame, index: Index, after: int, upto: int) -> DataFrame:
    """Queries (id, v, least: the score to beat, or null), one row a shelf with the lists there that are the query's after-th to upto-th nearest."""
    sent = queries.sparkSession.sparkContext.broadcast(index)

    def make():
        held = sent.value

        def kernel(batch: pa.RecordBatch) -> pa.Table:
            out = []
            for a in range(0, batch.num_rows, ASKED):
                some = batch.slice(a, ASKED)
                far = _distances(held.asked(held.vectors(some.column("v"))), held.centres)
                n, lists = far.shape
                near = np.argpartition(far, upto - 1, axis=1)[:, :upto] if upto < lists else np.tile(np.arange(lists), (n, 1))
                if after:
                    inner = np.argpartition(np.take_along_axis(far, near, 1), after - 1, axis=1)[:, after:] if after < near.shape[1] else near[:, :0]
                    near = np.take_along_axis(near, inner, 1)
                own, of = np.repeat(np.arange(n), near.shape[1]), near.ravel()
                parts = held.parts[of]
                own, of = np.repeat(own, parts), np.repeat(of, parts)
                shelf = held.shelf[of] + np.arange(len(of)) - np.repeat(np.cumsum(parts) - parts, parts)
                order = np.lexsort((of, own, shelf))
                own, of, shelf = own[order], of[order].astype(np.int32), shelf[order]
                new = np.flatnonzero(np.concatenate([[True], (own[1:] != own[:-1]) | (shelf[1:] != shelf[:-1])])) if len(own) else np.empty(0, np.intp)
                data = of.tobytes()
                cuts = np.append(new, len(of)).tolist()
                who = pa.array(own[new])
                m = len(new)
                cols = [pa.array(shelf[new].astype(np.int32)), pa.array(np.ones(m, np.int32)), pa.nulls(m, pa.int32()), some.column("id").take(who), some.column("v").take(who), pa.array([data[4 * x : 4 * y] for x, y in zip(cuts, cuts[1:])], pa.binary()), some.column("least").take(who)]
                out.append(pa.RecordBatch.from_arrays(cols, ["shelf", "kind", "list", "id", "v", "lists", "least"]))
            return pa.Table.from_batches(out)

        return kernel

    return by_batches(queries.select("id", "v", "least"), SHELVED, make)


def scan(q: np.ndarray, x: np.ndarray, bound: np.ndarray, k: int, ends: list[int], limits: list[float]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Pairs (query, row, distance) that pass the test after every block of columns, and lie within the query's bound at last.

    bound: a distance for each query; of rows that are all measured whole the k-th tightens it.
    """
    sums, a = np.zeros((len(q), len(x)), np.float32), 0
    i = j = s = None
    for b, limit in zip(ends, limits):
        last = b == ends[-1]
        if i is None:
            qa, xa = q[:, a:b], x[:, a:b]
            sums += (qa * qa).sum(1)[:, None] + (xa * xa).sum(1)[None, :] - 2 * (qa @ xa.T)
            if last and len(x) >= k:
                bound = np.minimum(bound, np.partition(sums, k - 1, axis=1)[:, k - 1])
            ok = sums <= (bound * limit * (1 + 1e-4) + 1e-6)[:, None]
            if last or np.count_nonzero(ok) < DENSE * ok.size:
                i, j = np.nonzero(ok)
                s = sums[i, j]
        else:
            part = q[i, a:b] - x[j, a:b]
            s = s + np.einsum("ij,ij->i", part, part)
            ok = s <= bound[i] * limit * (1 + 1e-4) + 1e-6
            i, j, s = i[ok], j[ok], s[ok]
        a = b
    return i, j, s


class Shelf:
    """The candidates of one shelf, list by list, and the search of some queries in them."""

    def __init__(self, index: Index, lists: np.ndarray, ids: np.ndarray, v: np.ndarray, k: int):
        order = np.argsort(lists, kind="stable")
        self.index, self.k = index, k
        self.ids, self.v = ids[order], v[order]
        self.x = index.placed(self.v) @ index.turn
        names, start, n = np.unique(lists[order], return_index=True, return_counts=True)
        self.at = {int(i): (int(a), int(a + m)) for i, a, m in zip(names, start, n)}

    def search(self, v: np.ndarray, probes: list[np.ndarray], least: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(query, id, score) of the k best of each query (by position)."""
        index, k = self.index, self.k
        q = index.asked(v) @ index.turn
        wide = v.astype(np.float64)
        bound = (wide * wide).sum(1) + index.top**2 - 2 * least
        bound = np.where(np.isnan(bound), np.inf, np.maximum(bound, 0)).astype(np.float32)
        best = np.full((len(v), k), np.inf, np.float32)
        who = np.repeat(np.arange(len(v)), [len(p) for p in probes])
        of = np.concatenate(probes) if probes else np.empty(0, np.int32)
        order = np.argsort(of, kind="stable")
        who, of = who[order], of[order]
        names, start, n = np.unique(of, return_index=True, return_counts=True)
        found: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        for name, a, m in zip(names.tolist(), start.tolist(), n.tolist()):
            lo, hi = self.at.get(name, (0, 0))
            own = who[a : a + m]
            for c in range(lo, hi, ROWS):
                i, j, s = scan(q[own], self.x[c : min(hi, c + ROWS)], bound[own], k, index.ends, index.limits)
                if not len(i):
                    continue
                i = own[i]
                found.append((i, j + c, s))
                # the k least so far of each query that got something
                order = np.lexsort((s, i))
                i, s = i[order], s[order]
                first = np.flatnonzero(np.concatenate([[True], i[1:] != i[:-1]]))
                count = np.diff(np.append(first, len(i)))
                rank = np.arange(len(i)) - np.repeat(first, count)
                fits = rank < k
                fresh = np.full((len(first), k), np.inf, np.float32)
                fresh[np.repeat(np.arange(len(first)), count)[fits], rank[fits]] = s[fits]
                some = i[first]
                best[some] = np.partition(np.concatenate([best[some], fresh], axis=1), k - 1, axis=1)[:, :k]
                bound[some] = np.minimum(bound[some], best[some].max(axis=1))
        if not found:
            return np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0)
        i, j, s = (np.concatenate(z) for z in zip(*found))
        ok = s <= bound[i] * (1 + 2e-4) + 1e-5
        i, j = i[ok], j[ok]
        score = np.concatenate([(self.v[j[a : a + 65_536]].astype(np.float64) * wide[i[a : a + 65_536]]).sum(axis=1) for a in range(0, len(i), 65_536)])
        ids = self.ids[j]
        order = np.lexsort((ids, -score, i))
        i, ids, score = i[order], ids[order], score[order]
        new = np.concatenate([[True], (i[1:] != i[:-1]) | (ids[1:] != ids[:-1]) | (score[1:] != score[:-1])])  # rows that repeat
        i, ids, score = i[new], ids[new], score[new]
        first = np.flatnonzero(np.concatenate([[True], i[1:] != i[:-1]]))
        rank = np.arange(len(i)) - np.repeat(first, np.diff(np.append(first, len(i))))
        return i[rank < k], ids[rank < k], score[rank < k]


def answers(candidates: DataFrame, queries: DataFrame, index: Index, k: int) -> DataFrame:
    """(query_id, vec_id, score): of every query and shelf the k best."""
    sent = candidates.sparkSession.sparkContext.broadcast(index)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: Index = sent.value
        parts: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        shelf, at = None, None
        for batch in batches:
            # a partition holds one shelf, or several one after the other: candidates first, then queries
            where, kind = batch.column("shelf").to_numpy(), batch.column("kind").to_numpy()
            cuts = [0, *(np.flatnonzero((np.diff(where) != 0) | (np.diff(kind) != 0)) + 1).tolist(), len(where)]
            for a, b in zip(cuts, cuts[1:]):
                if a == b:
                    continue
                some = batch.slice(a, b - a)
                if kind[a] == 0:
                    if where[a] != at:
                        parts, shelf, at = [], None, where[a]
                    parts.append((some.column("list").to_numpy(), some.column("id").to_numpy(), held.vectors(some.column("v"))))
                    continue
                if where[a] != at or not parts and shelf is None:
                    continue
                if shelf is None:
                    shelf, parts = Shelf(held, *(np.concatenate(z) for z in zip(*parts)), k), []
                for c in range(0, b - a, ASKED):
                    piece = some.slice(c, ASKED)
                    probes = [np.frombuffer(x, np.int32) for x in piece.column("lists").to_pylist()]
                    i, ids, score = shelf.search(held.vectors(piece.column("v")), probes, piece.column("least").to_numpy(zero_copy_only=False).astype(float))
                    yield pa.RecordBatch.from_arrays([pa.array(piece.column("id").to_numpy()[i]), pa.array(ids), pa.array(score)], ["query_id", "vec_id", "score"])

    both = candidates.unionByName(queries)
    return both.repartitionById(index.shelves, F.col("shelf")).sortWithinPartitions("shelf", "kind").mapInArrow(run, "query_id bigint, vec_id bigint, score double")


def _ranked(found: DataFrame, by: str, k: int) -> DataFrame:
    place = Window.partitionBy(by).orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(place)).where(F.col("rank") <= k)


def searched(vectors: DataFrame, key: str, vector: str, is_query: Column, k: int = K) -> DataFrame:
    """(query_id, rank, vec_id, score): is_query is over the column `id`."""
    rows = read(vectors, key, vector, k)
    if rows is None or rows.n < 2:
        return vectors.sparkSession.createDataFrame([], "query_id bigint, rank int, vec_id bigint, score double")
    index = fitted(rows, k)
    more = k + 1  # one for the query itself, which is a candidate like any other
    # queries that are copies of each other are asked once, by the least id
    names = rows.chosen(rows.marks).where(is_query).select("id", "print").distinct()
    same = keep(names.groupBy("print").agg(F.min("id").alias("asked"), F.count(F.lit(1)).alias("n")), "asked")
    members = None
    queries = rows.vectors(is_query).dropDuplicates(["id"]) if rows.marks.count() != rows.n else rows.vectors(is_query)
    queries = queries.select("id", "v")
    if not same.where("n > 1").isEmpty():
        members = keep(names.join(same.select(F.col("print").alias("__p"), "asked"), F.col("print") == F.col("__p")).select("id", "asked"), "members")
        queries = queries.join(same.select(F.col("asked").alias("id")), "id", "left_semi")
    queries = keep(queries, "queries")
    candidates = shelved(rows.candidates(), index)
    first = keep(_ranked(answers(candidates, asked(queries.withColumn("least", F.lit(None).cast("double")), index, 0, index.first), index, more), "query_id", more), "first")
    found = first.drop("rank")
    if index.first < index.probes:
        least = first.where(F.col("rank") == more).select(F.col("query_id").alias("__q"), F.col("score").alias("least"))
        bounded = queries.join(least, F.col("id") == F.col("__q"), "left").select("id", "v", "least")
        rest = answers(candidates, asked(bounded, index, index.first, index.probes), index, more)
        found = keep(_ranked(found.unionByName(rest), "query_id", more), "found").drop("rank")
    enough = min(more, rows.n)
    full = found.groupBy("query_id").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= enough).select(F.col("query_id").alias("id"))
    short = keep(queries.join(full, "id", "left_anti").withColumn("least", F.lit(None).cast("double")), "short")
    if not short.isEmpty():
        lists = len(index.centres)
        again = answers(candidates, asked(short, index, 0, lists), index, more)
        found = keep(_ranked(found.unionByName(again).dropDuplicates(["query_id", "vec_id"]), "query_id", more), "filled").drop("rank")
    if members is not None:
        found = found.join(members, F.col("query_id") == F.col("asked")).select(F.col("id").alias("query_id"), "vec_id", "score")
    forget(*rows.tables, queries, short, same)
    return _ranked(found.where(F.col("vec_id") != F.col("query_id")), "query_id", k).select("query_id", "rank", "vec_id", "score")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return searched(table(spark, sf_dir, "embeddings"), "vec_id", "embedding", F.col("id") % 20 == 0)


def exact(vectors: DataFrame, key: str, vector: str, ids: list[int], k: int = K) -> dict[int, list[int]]:
    """Brute force on the driver, for measuring recall on small tables; rows of one id are taken to be equal."""
    got = {r["id"]: r["v"] for r in usable(vectors.select(F.col(key).cast("bigint").alias("id"), F.col(vector).cast("array<double>").alias("v")).where("id is not null and v is not null"), True).collect()}
    all_ids = np.array(sorted(got))
    v = np.array([np.frombuffer(bytes(got[i])) for i in all_ids.tolist()])
    at = {i: n for n, i in enumerate(all_ids.tolist())}
    out = {}
    for i in ids:
        if i in at:
            s = (v * v[at[i]]).sum(axis=1)
            order = [j for j in np.lexsort((all_ids, -s)) if all_ids[j] != i][:k]
            out[i] = all_ids[order].tolist()
    return out
