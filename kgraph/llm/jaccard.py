"""N-gram Jaccard join as a metric-space join: components of documents whose 5-word shingle sets are alike.

Jaccard distance is a metric, so a pivot p tells of x and y that |d(x, p) - d(y, p)| <= d(x, y). Equal sets become one
node. Sets at distance 1 from each other, most pairs by far, are alike to every pivot that is neither of them, so they are
kept apart before: two sets within the radius share one of the first n - ceil(3n/4) + 1 shingles of a common order
(rare ones first, by counts over the whole corpus; any order is exact), and the connected stars of such sharing are closed
regions, which no link leaves. All links are then found by pivots, in regions of any size:

* Some sets of a region, chosen by hash, are its pivots. Every set is measured against every pivot, those within the radius
  are linked to it, and the pivots are done with.
* A set's Voronoi cell is that of its nearest pivot, or the far cell if all are farther than FAR. There it meets whatever may be
  within the radius: guests are copied over the border into every cell whose pivot is nearer than their own plus twice the radius,
  and into the far cell if they are within the radius of that. Guests needn't meet each other.
* Sets that links connect already needn't meet either. A cell takes as guests what is not connected to its pivot, unless that
  isn't connected to its own pivot and so meets all there; and where a set of its own is not connected to the pivot, whatever is
  within the radius of the range of such sets' distances to the pivot. Its own sets stay by the same window.
* Cells are joined again in the same way, with pivots from among their own sets, until none are left. If cells overlap so
  much that they save no work, their sets go on as one cell, or if that is large, as blocks that meet in pairs.

So a group of near copies, however large, costs its distances to some pivots, and what is near it but not of it. Regions
beyond REGION shingles are split by all tasks together, each of a cell's salts holding about half of REGION with a copy of
the pivots; smaller ones are joined in one task.

Edge cases: null and blank texts have empty sets and stay alone; fewer than five words make one shingle; rows of one
doc_id are one document and connect what they are alike to; rows without a doc_id make no links, and get the
component of an equal set if there is one; an empty table gives an empty result; texts are read whole.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from kgraph.llm.common import WORD, Ids, keep, mixed, table, texts, unused, windows
from kgraph.llm.components import rooted
from kgraph.operators.localforest import roots_of

WIDTH = 5
#: Linked: 100 * intersection >= ALIKE * union.
ALIKE = 75
RADIUS, FAR = 1 - ALIKE / 100, 0.5
EPS = 1e-9
#: Hash classes of shingles (bits), how many make one row of counts, and what makes one common: times the mean.
CLASS_BITS, ROW, HOT = 21, 1 << 12, 8
#: Shingles in a group that is sorted at once, about.
PART = 1 << 20
#: Shingles of a region that one task joins by itself.
REGION = 1_000_000
#: The most pivots of a cell in one turn, and of how many sets one is a pivot in small ones.
PIVOTS, OF = 64, 8
#: Cells are not worth making if their pairs of sets together are more than this part of the region's.
WORTH = 0.5


def shingles(cache: Ids, text: bytes) -> np.ndarray:
    """The distinct shingles' hashes, sorted. A text of fewer words than WIDTH is one shingle."""
    ids = cache.array(text.lower().split())
    if not len(ids):
        return ids
    if len(ids) < WIDTH:
        return mixed(windows(ids, len(ids)) ^ np.uint64(len(ids)))
    return np.unique(windows(ids, WIDTH))


def classes(u: np.ndarray) -> np.ndarray:
    return (u >> np.uint64(64 - CLASS_BITS)).astype(np.intp)


def prefix_length(n: int) -> int:
    """Two sets within the radius can't both miss each other in this many of a set's shingles."""
    return n - (ALIKE * n + 99) // 100 + 1


#: Texts whose shingles one worker holds at a time; batches are worked through in slices of so many rows.
HELD = 1_024


def slices(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for a in range(0, batch.num_rows, HELD):
            yield batch.slice(a, HELD)


READ = "id bigint, n bigint, print binary, row int, counts binary"


def read_sets(docs: DataFrame) -> DataFrame:
    """One pass over (id, text): for each row its set's size n and 128-bit fingerprint (null: empty set), and for each task how many shingles each class has (row, counts)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache, sums, names = Ids(), np.zeros(1 << CLASS_BITS, np.int64), ["id", "n", "print", "row", "counts"]
        for batch in slices(batches):
            sets = [shingles(cache, t) for t in texts(batch)]
            if sets:
                sums += np.bincount(classes(np.concatenate(sets)), minlength=len(sums))
            none = pa.nulls(len(sets))
            prints = pa.array([xxhash.xxh3_128_digest(u.tobytes()) if len(u) else None for u in sets], pa.binary())
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array([len(u) for u in sets], pa.int64()), prints, none.cast(pa.int32()), none.cast(pa.binary())], names)
        rows = np.minimum(sums, 65_535).astype(np.uint16).reshape(-1, ROW)
        at = np.flatnonzero(rows.any(axis=1))
        if len(at):
            none = pa.nulls(len(at))
            yield pa.RecordBatch.from_arrays([none.cast(pa.int64()), none.cast(pa.int64()), none.cast(pa.binary()), pa.array(at.astype(np.int32)), pa.array([rows[i].tobytes() for i in at], pa.binary())], names)

    return docs.select("id", "text").mapInArrow(run, READ)


def common_classes(read: DataFrame) -> np.ndarray:
    """Which classes hold HOT times the mean of shingles or more: 2 ** CLASS_BITS flags come to the driver."""

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for row, counts in zip(batch.column("row").to_pylist(), batch.column("counts").to_pylist()):
                sums[row] = sums.get(row, 0) + np.frombuffer(counts, np.uint16).astype(np.int64)
        for row, total in sums.items():
            yield pa.RecordBatch.from_arrays([pa.array([row], pa.int32()), pa.array([total.astype(np.uint32).tobytes()], pa.binary())], ["row", "counts"])

    all_ = np.zeros(((1 << CLASS_BITS) // ROW, ROW))
    for r in read.where("row is not null").select("row", "counts").repartition("row").mapInArrow(add, "row int, counts binary").collect():
        all_[r["row"]] = np.frombuffer(r["counts"], np.uint32)
    flat = all_.ravel()
    return flat >= np.maximum(HOT * flat.mean(), HOT)


PARTS = "kind int, part int, tokens array<bigint>, owners array<bigint>, extra array<bigint>"
TOKENS, NEED, CHOSEN = 0, 1, 2


def _lists(ends: np.ndarray, values: np.ndarray) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(values))


def _grouped(kind: int, part: np.ndarray, tokens: np.ndarray, owners: np.ndarray, extra: np.ndarray) -> pa.RecordBatch:
    """One row a part, with its entries as lists."""
    order = np.argsort(part, kind="stable")
    part = part[order]
    starts = np.flatnonzero(np.concatenate([[True], part[1:] != part[:-1]])) if len(part) else np.empty(0, np.intp)
    ends = np.append(starts, len(part))
    columns = [_lists(ends, x[order].astype(np.int64, copy=False)) for x in (tokens.view(np.int64), owners, extra)]
    return pa.RecordBatch.from_arrays([pa.array(np.full(len(starts), kind, np.int32)), pa.array(part[starts].astype(np.int32)), *columns], ["kind", "part", "tokens", "owners", "extra"])


def _part(keys: np.ndarray, parts: int) -> np.ndarray:
    """Which of so many equal ranges of 64-bit keys each is in."""
    return ((keys >> np.uint64(32)) * np.uint64(parts) >> np.uint64(32)).astype(np.int32)


def _owner_part(owners: np.ndarray, parts: int) -> np.ndarray:
    return _part(mixed(owners.view(np.uint64)), parts)


def first_shingles(docs: DataFrame, common: np.ndarray, parts: int) -> DataFrame:
    """(shingle, id): each set's first shingles in the common order, but for those that no other set has.

    The order: half of the shingles, by a bit of theirs, without the common classes, by the exact number of sets that
    have them; then the others. Entries travel as lists, in `parts` groups of them, one a partition, so that sorting and counting
    run over arrays. A copy of a set that its task has seen makes no entries.
    """
    sent = docs.sparkSession.sparkContext.broadcast(common)

    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache, hot, seen = Ids(), sent.value, set()
        for batch in slices(batches):
            low, ids, sizes, need, more, more_ids = [], [], [], [], [], []
            for i, t in zip(batch.column("id").to_pylist(), texts(batch)):
                u = shingles(cache, t)
                mark = xxhash.xxh3_128_digest(u.tobytes())
                if not len(u) or mark in seen:
                    continue
                seen.add(mark)
                flagged = hot[classes(u)]
                early = ((u & np.uint64(1)) == 0) & ~flagged
                mine = u[early]
                left = prefix_length(len(u)) - len(mine)
                if left > 0:
                    rest = ~early
                    late = u[rest][np.argsort(flagged[rest], kind="stable")][:left]
                    more.append(late)
                    more_ids += [i] * len(late)
                low.append(mine)
                ids.append(i)
                sizes.append(len(mine))
                need.append(left)
            if ids:
                owner = np.array(ids, np.int64)
                tokens = np.concatenate(low)
                yield _grouped(TOKENS, _part(tokens, parts), tokens, np.repeat(owner, sizes), np.zeros(len(tokens), np.int64))
                yield _grouped(NEED, _owner_part(owner, parts), np.zeros(len(owner), np.int64), owner, np.array(need, np.int64))
            if more:
                own = np.array(more_ids, np.int64)
                yield _grouped(CHOSEN, _owner_part(own, parts), np.concatenate(more), own, np.zeros(len(own), np.int64))

    def joined(rows: pa.Table, *names: str) -> list[np.ndarray]:
        return [np.concatenate([c.flatten().to_numpy() for c in rows.column(n).chunks]) for n in names]

    def shared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Entries of shingles that two sets or more have, with their number, by owner."""
        for (kind, _), rows in runs(batches, ["kind", "part"]):
            if kind != TOKENS:
                yield from rows.to_batches()
                continue
            tokens, owners = joined(rows, "tokens", "owners")
            order = np.lexsort((owners, tokens))
            tokens, owners = tokens[order], owners[order]
            new = np.concatenate([[True], (tokens[1:] != tokens[:-1]) | (owners[1:] != owners[:-1])])
            tokens, owners = tokens[new], owners[new]
            starts = np.flatnonzero(np.concatenate([[True], tokens[1:] != tokens[:-1]]))
            n = np.diff(np.append(starts, len(tokens)))
            n = np.repeat(n, n)
            several = n > 1
            if several.any():
                yield _grouped(TOKENS, _owner_part(owners[several], parts), tokens[several], owners[several], n[several])

    def choose(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Of each owner's entries those that its prefix holds: NEED says how many, less the entries that it has."""
        def out(tokens: np.ndarray, owners: np.ndarray) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(tokens), pa.array(owners)], ["shingle", "id"])

        known: tuple[int, np.ndarray, np.ndarray] | None = None
        for (part, kind), rows in runs(batches, ["part", "kind"]):
            if kind == CHOSEN:
                yield out(*joined(rows, "tokens", "owners"))
            elif kind == NEED:
                known = (part, *joined(rows, "owners", "extra"))
            else:
                tokens, owners, n = joined(rows, "tokens", "owners", "extra")
                assert known and known[0] == part
                who, at, times = np.unique(known[1], return_index=True, return_counts=True)
                need = np.where(times > 1, 1 << 40, known[2][at])  # several texts of one id: all entries
                order = np.lexsort((tokens, n, owners))
                tokens, owners = tokens[order], owners[order]
                starts = np.flatnonzero(np.concatenate([[True], owners[1:] != owners[:-1]]))
                count = np.diff(np.append(starts, len(owners)))
                rank = np.arange(len(owners)) - np.repeat(starts, count)
                fits = rank < np.repeat(need[np.searchsorted(who, owners[starts])] + count, count)
                yield out(tokens[fits], owners[fits])

    got = docs.where("id is not null").select("id", "text").mapInArrow(spread, PARTS)
    got = got.repartitionById(parts, F.col("part")).sortWithinPartitions("kind", "part").mapInArrow(shared, PARTS)
    return got.repartitionById(parts, F.col("part")).sortWithinPartitions("part", F.when(F.col("kind") == NEED, 0).otherwise(1), "kind").mapInArrow(choose, "shingle bigint, id bigint")


class Union:
    """Disjoint sets of positions; a root is the least id of its set."""

    def __init__(self, ids: list[int]):
        self.ids, self.up = ids, list(range(len(ids)))

    def root(self, i: int) -> int:
        while self.up[i] != i:
            self.up[i] = self.up[self.up[i]]
            i = self.up[i]
        return i

    def link(self, i: int, j: int) -> None:
        i, j = self.root(i), self.root(j)
        if i != j:
            if self.ids[j] < self.ids[i]:
                i, j = j, i
            self.up[j] = i


class Pivots:
    """Sets as an inverted list, to measure others against all of them at once."""

    def __init__(self, sets: list[np.ndarray], sizes: np.ndarray | None = None):
        held = np.array([len(s) for s in sets])
        self.sizes = held if sizes is None else sizes  # sizes: where the sets come without some shingles that no other has
        tokens = np.concatenate(sets)
        owners = np.repeat(np.arange(len(sets)), held)
        order = np.argsort(tokens, kind="stable")
        self.owners = owners[order]
        self.tokens, self.start, self.n = np.unique(tokens[order], return_index=True, return_counts=True)

    def shared(self, sets: list[np.ndarray]) -> np.ndarray:
        """A matrix sets x pivots of intersection sizes."""
        tokens = np.concatenate(sets)
        rows = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
        if not len(self.tokens):
            return np.zeros((len(sets), len(self.sizes)), np.int64)
        at = np.minimum(np.searchsorted(self.tokens, tokens), len(self.tokens) - 1)
        hit = self.tokens[at] == tokens
        at, rows = at[hit], rows[hit]
        n = self.n[at]
        cell = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(self.start[at], n)
        flat = np.repeat(rows, n) * len(self.sizes) + self.owners[cell]
        return np.bincount(flat, minlength=len(sets) * len(self.sizes)).reshape(len(sets), -1)


#: Sets measured at once.
MEASURED = 4_096


def measured(inter: np.ndarray, sizes: np.ndarray, pivots: np.ndarray, own: np.ndarray) -> tuple[np.ndarray, ...]:
    """Of sets against pivots: distances, links, the nearest pivot (-1: the far cell is home, or none), which cells may hold a set, and whether the far one may.

    own: not a guest.
    """
    union = sizes[:, None] + pivots[None, :] - inter
    d = 1 - inter / union
    least = d.min(axis=1)
    home = np.where(own & (least <= FAR + EPS), d.argmin(axis=1), -1)
    near = np.where(own, np.where(least <= FAR + EPS, least + 2 * RADIUS, -1), FAR + RADIUS)[:, None] + EPS >= d
    return d, 100 * inter >= ALIKE * union, home, near & (d < 1), least > FAR - RADIUS - EPS


def _linked_to(union: Union, now: list[int], x: np.ndarray, other: list[int], y: np.ndarray) -> None:
    """Links now[x] and other[y], pair by pair: first among themselves on arrays, then a link for each set that has a root."""
    if len(x):
        both = [*now, *other]
        up = roots_of(len(both), x, y + len(now))
        for i in np.flatnonzero(up != np.arange(len(both))).tolist():
            union.link(both[i], both[int(up[i])])


def _shared_only(sets: list[np.ndarray]) -> list[np.ndarray]:
    """The sets without the shingles that only one of them has, as small numbers: intersections stay as they are."""
    tokens = np.concatenate(sets)
    _, number, times = np.unique(tokens, return_inverse=True, return_counts=True)
    some = times[number] > 1
    ends = np.cumsum([0, *map(len, sets)])
    return [number[a:b][some[a:b]] for a, b in zip(ends, ends[1:])]


def join_region(sets: list[np.ndarray], union: Union, tally: dict[str, int] | None = None, own: list[bool] | None = None) -> None:
    """Links whatever is within the radius, but for guests among each other. own: not a guest; tally counts distances to pivots, cells, and turns without cells."""
    tally = tally if tally is not None else {}
    sizes = np.array([len(x) for x in sets])
    held = _shared_only(sets)
    mine = np.ones(len(sets), bool) if own is None else np.array(own)
    stack = [(np.flatnonzero(mine).tolist(), np.flatnonzero(~mine).tolist())]
    while stack:
        now, guests = stack.pop()
        if not now or len({union.root(i) for i in [*now, *guests]}) < 2:
            continue
        k = min(PIVOTS, max(1, len(now) // OF))
        now = sorted(now, key=lambda i: ((union.ids[i] * 0x9E3779B1) & 0xFFFFFFFF, union.ids[i], i))
        chosen, rest = now[:k], [*now[k:], *guests]
        if not rest:
            continue
        first = len(now) - k  # where guests begin
        measure = Pivots([held[i] for i in chosen], sizes[chosen])
        if k > 1:
            inner = measure.shared([held[i] for i in chosen])
            x, y = np.nonzero(100 * inner >= ALIKE * (measure.sizes[:, None] + measure.sizes[None, :] - inner))
            _linked_to(union, chosen, x, chosen, y)
        parts = []
        for a in range(0, len(rest), MEASURED):
            some = rest[a : a + MEASURED]
            parts.append(measured(measure.shared([held[i] for i in some]), sizes[some], measure.sizes, np.arange(a, a + len(some)) < first))
            _linked_to(union, some, *_swap(np.nonzero(parts[-1][1]), chosen))
        tally["distances"] = tally.get("distances", 0) + k * len(rest)
        d, _, home, near, away = (np.concatenate(z) for z in zip(*parts))
        roots, tops = np.array([union.root(i) for i in rest]), np.array([union.root(i) for i in chosen])
        stray = (home >= 0) & (roots != tops[home])  # not connected to its own pivot
        cells = []
        for c in np.unique(home[home >= 0]).tolist():
            at = np.flatnonzero(near[:, c])
            far, inside = d[at, c], home[at] == c
            other = roots[at] != tops[c]
            strange = inside & other
            open_ = other & ~inside & ~stray[at]
            within = lambda of: (far >= far[of].min() - RADIUS - EPS) & (far <= far[of].max() + RADIUS + EPS) if of.any() else np.zeros(len(far), bool)  # noqa: B023, E731
            open_ &= within(inside)
            kept = open_ | (within(strange) & ~inside) | (inside & (other | within(strange | open_)))
            if (kept & inside).any() and kept.sum() > 1:
                cells.append((at[kept & inside], at[kept & ~inside]))
        lone = np.flatnonzero((home < 0) & (np.arange(len(rest)) < first))
        if len(lone):
            cells.append((lone, np.flatnonzero(away & ((home >= 0) | (np.arange(len(rest)) >= first)))))
        if len(cells) > 1 and sum(len(h) * (len(h) + len(g)) for h, g in cells) > WORTH * first * len(rest):
            cells = [(np.arange(first), np.arange(first, len(rest)))]
            tally["whole"] = tally.get("whole", 0) + 1
        else:
            tally["cells"] = tally.get("cells", 0) + len(cells)
        stack += [([rest[i] for i in h.tolist()], [rest[i] for i in g.tolist()]) for h, g in cells]


def _swap(pairs: tuple[np.ndarray, np.ndarray], chosen: list[int]) -> tuple[np.ndarray, list[int], np.ndarray]:
    return pairs[0], chosen, pairs[1]


def runs(batches: Iterator[pa.RecordBatch], keys: list[str]) -> Iterator[tuple[tuple, pa.Table]]:
    """Consecutive rows of equal keys, across batches."""
    held: list[pa.RecordBatch] = []
    last = None
    for batch in batches:
        if not batch.num_rows:
            continue
        values = list(zip(*(batch.column(k).to_pylist() for k in keys)))
        a = 0
        for b in [*(i for i in range(1, len(values)) if values[i] != values[i - 1]), len(values)]:
            if values[a] != last and held:
                yield last, pa.Table.from_batches(held)
                held = []
            last = values[a]
            held.append(batch.slice(a, b - a))
            a = b
    if held:
        yield last, pa.Table.from_batches(held)


def joined_locally(items: DataFrame) -> DataFrame:
    """Links (a, b) among the rows (cell, id, own, text) of each cell: of every id to the least id connected to it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = Ids()
        for _, rows in runs(batches, ["cell"]):
            ids = rows.column("id").to_pylist()
            sets = [shingles(cache, t or b"") for t in rows.column("text").cast(pa.large_binary()).to_pylist()]
            union, first = Union(ids), {}
            for i, x in enumerate(ids):
                union.link(i, first.setdefault(x, i))
            join_region(sets, union, own=rows.column("own").to_pylist())
            roots = [ids[union.root(i)] for i in range(len(ids))]
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(roots, pa.int64())], ["a", "b"])

    return items.select("cell", "id", "own", "text").repartition("cell").sortWithinPartitions("cell").mapInArrow(run, "a bigint, b bigint").where("a <> b")


SPLIT = "cell string, id bigint, own boolean, pivot bigint, d double, home bigint, link bigint"


def split(items: DataFrame) -> DataFrame:
    """One turn over large cells (cell, id, own, text, salts). Rows (cell, id, own, pivot, d, home, link): a set against each pivot that may
    hold it, with the pivot that is home (null: the far cell, or a guest); pivot null: the far cell may hold it. link, on rows of
    their own: what a set or pivot is connected to by the pivots, one a set.

    Of every cell's own rows the PIVOTS of least hash go to each of its salts, where distances are taken.
    """
    order = Window.partitionBy("cell").orderBy(F.xxhash64("id"), "id")
    pivots = items.where("own").withColumn("__n", F.row_number().over(order)).where(F.col("__n") <= PIVOTS).drop("__n")
    dealt = items.withColumn("salt", F.pmod(F.xxhash64("id", F.lit(1)), F.col("salts"))).withColumn("item", F.lit(1))
    shown = pivots.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("salts") - 1))).withColumn("item", F.lit(0))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = Ids()
        chosen, mine, measure, at = np.empty(0, np.int64), set(), None, None
        for (cell, _, item), rows in runs(batches, ["cell", "salt", "item"]):
            ids = rows.column("id").to_pylist()
            if not item:
                chosen, mine, at = np.array(ids, np.int64), set(ids), cell
                measure = Pivots([shingles(cache, t or b"") for t in rows.column("text").cast(pa.large_binary()).to_pylist()])
                continue
            assert at == cell and measure is not None
            flags = rows.column("own").to_pylist()
            for a in range(0, len(ids), HELD):
                some, own = np.array(ids[a : a + HELD], np.int64), np.array(flags[a : a + HELD])
                sets = [shingles(cache, t or b"") for t in rows.column("text").slice(a, HELD).cast(pa.large_binary()).to_pylist()]
                d, links, home, near, away = measured(measure.shared(sets), np.array([len(s) for s in sets]), measure.sizes, own)
                rest = np.array([i not in mine for i in some.tolist()])
                x, y = np.nonzero(near & rest[:, None])
                z = np.flatnonzero(away & rest)
                i, j = np.nonzero(links)
                all_ = np.concatenate([chosen, some])
                up = roots_of(len(all_), j, i + len(chosen))
                c = np.flatnonzero(all_[up] != all_)
                near_n, far_n, n = len(x), len(z), len(x) + len(z) + len(c)
                who = np.concatenate([x, z])
                part = np.repeat([0, 1, 2], [near_n, far_n, len(c)])
                padded = lambda *parts: np.concatenate([*parts, np.zeros(n - sum(map(len, parts)), parts[0].dtype)])
                cols = [
                    pa.array([cell] * n, pa.string()), pa.array(np.concatenate([some[who], all_[c]])), pa.array(padded(own[who])), pa.array(padded(chosen[y]), mask=part > 0), pa.array(padded(d[x, y]), mask=part > 0),
                    pa.array(padded(chosen[np.maximum(home[who], 0)]), mask=padded(home[who] < 0) | (part > 1)), pa.array(np.concatenate([np.zeros(len(who), np.int64), all_[up[c]]]), mask=part < 2),
                ]
                yield pa.RecordBatch.from_arrays(cols, ["cell", "id", "own", "pivot", "d", "home", "link"])

    both = dealt.unionByName(shown).repartition("cell", "salt").sortWithinPartitions("cell", "salt", "item")
    return both.select("cell", "salt", "item", "id", "own", "text").mapInArrow(run, SPLIT)


def _cells_of(got: DataFrame, links: DataFrame) -> DataFrame:
    """(up, cell, id, own) of the cells to be joined next, from what split() gave and the links so far: join_region's rules."""
    held, roots = got.where(F.col("link").isNull()), rooted(links)
    for c in ("id", "pivot", "home"):
        names = roots.select(F.col("node").alias("__node"), F.col("root").alias("__root"))
        held = held.join(names, F.col(c) == F.col("__node"), "left").withColumn(f"{c}_root", F.coalesce("__root", c)).drop("__node", "__root")
    near = held.where(F.col("pivot").isNotNull()).select(
        "cell", "id", "pivot", "d", (F.col("id_root") != F.col("pivot_root")).alias("other"), F.coalesce(F.col("pivot") == F.col("home"), F.lit(False)).alias("inside"),
        F.coalesce(F.col("id_root") != F.col("home_root"), F.lit(False)).alias("stray"),
    )
    strange, open_ = F.col("other") & F.col("inside"), F.col("other") & ~F.col("inside") & ~F.col("stray")
    range_ = lambda of, name: [F.min(F.when(of, F.col("d"))).alias(f"{name}_low"), F.max(F.when(of, F.col("d"))).alias(f"{name}_high")]
    edge = near.groupBy(F.col("cell").alias("__c"), F.col("pivot").alias("__p")).agg(*range_(F.col("inside"), "in"), *range_(strange, "strange"), *range_(strange | open_, "any"))
    within = lambda name: F.coalesce(F.col("d").between(F.col(f"{name}_low") - RADIUS - EPS, F.col(f"{name}_high") + RADIUS + EPS), F.lit(False))
    kept = F.when(F.col("inside"), F.col("other") | within("any")).otherwise((open_ & within("in")) | within("strange"))
    cells = near.join(edge, (F.col("cell") == F.col("__c")) & (F.col("pivot") == F.col("__p"))).where(kept).select(F.col("cell").alias("up"), F.concat_ws("/", "cell", "pivot").alias("cell"), "id", F.col("inside").alias("own"))
    away = held.where(F.col("pivot").isNull()).withColumn("lone", F.col("own") & F.col("home").isNull())
    some = away.where("lone").select(F.col("cell").alias("__c")).distinct()
    far = away.join(some, F.col("cell") == F.col("__c"), "left_semi").select(F.col("cell").alias("up"), F.concat_ws("/", "cell", F.lit("far")).alias("cell"), "id", F.col("lone").alias("own"))
    return cells.unionByName(far)


def linked(items: DataFrame, sizes: DataFrame, region: int = REGION) -> tuple[DataFrame, bool]:
    """Links (a, b) of all regions, and whether some were split; items: (cell, id, text), sizes: (cell, id, n)."""
    own = F.count(F.when(F.col("own"), 1)).alias("own")
    weight = lambda df: df.groupBy("cell").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("rows"), own)
    large = lambda df: weight(df).where((F.col("n") > region) & (F.col("own") > PIVOTS)).select("cell", "rows", F.col("own").alias("mine"), F.ceil(2 * F.col("n") / region).cast("bigint").alias("salts"))
    items, sizes = items.withColumn("own", F.lit(True)), sizes.withColumn("own", F.lit(True))
    heavy = keep(large(sizes), "heavy")
    if heavy.isEmpty():
        return joined_locally(items), False
    found = joined_locally(items.join(heavy, "cell", "left_anti"))
    texts_ = keep(items.join(heavy, "cell").select("id", "text"), "texts")
    now = keep(sizes.join(heavy, "cell").select("cell", "id", "n", "own", "salts"), "cells")
    links = None
    while True:
        got = keep(split(now.join(texts_, "id").select("cell", "id", "own", "text", "salts")), "split")
        fresh = got.where(F.col("link").isNotNull()).select(F.col("id").alias("a"), F.col("link").alias("b"))
        links = fresh if links is None else links.unionByName(fresh)
        made = keep(_cells_of(got, links), "made")
        # cells that save no work: the sets that are left, by blocks that meet in pairs
        size = made.groupBy("up", "cell").agg(F.count(F.lit(1)).cast("double").alias("k"), own).groupBy("up").agg(F.sum(F.col("k") * F.col("own")).alias("work"))
        crowded = keep(size.join(heavy, F.col("up") == F.col("cell")).where(F.col("work") > WORTH * F.col("rows").cast("double") * F.col("mine")).select(F.col("cell").alias("__cell"), F.col("salts").alias("blocks")), "crowded")
        found = found.unionByName(joined_locally(_paired(now, crowded).join(texts_, "id")))
        n = now.groupBy("id").agg(F.max("n").alias("n"))
        now = keep(made.join(crowded, F.col("up") == F.col("__cell"), "left_anti").select("cell", "id", "own").join(n, "id").select("cell", "id", "n", "own"), "cells")
        heavy = keep(large(now), "heavy")
        found = found.unionByName(joined_locally(now.join(heavy, "cell", "left_anti").join(texts_, "id")))
        if heavy.isEmpty():
            return found.unionByName(links), True
        now = keep(now.join(heavy, "cell").select("cell", "id", "n", "own", "salts"), "cells")


def _paired(now: DataFrame, crowded: DataFrame) -> DataFrame:
    """Rows (cell, id, own) of cells that pivots can't take apart: blocks of rows, each two of which meet in one task."""
    block = F.pmod(F.xxhash64("id", F.lit(2)), F.col("blocks"))
    got = now.join(crowded, F.col("cell") == F.col("__cell")).withColumn("block", block).withColumn("with", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("blocks") - 1)))
    return got.select(F.concat_ws("/", "cell", F.concat(F.lit("pair"), F.least("block", "with"), F.lit("-"), F.greatest("block", "with"))).alias("cell"), "id", "own")


def joined(docs: DataFrame, key: str = "doc_id", text: str = "text", region: int = REGION) -> DataFrame:
    """(key, n_shingles, component_id), one row for each row of docs."""
    rows = docs.select(F.col(key).cast("bigint").alias("id"), F.col(text).alias("text"))
    read = keep(read_sets(rows), "read")
    sets = read.where("row is null").select("id", "n", "print")
    total = sets.agg(F.sum("n")).first()[0] or 0
    parts = max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-total // PART))
    named = sets.where(F.col("print").isNotNull() & F.col("id").isNotNull())
    nodes = keep(named.groupBy("print").agg(F.min("id").alias("node")), "nodes")
    node_of = keep(named.distinct().join(nodes, "print").select("id", "node").distinct(), "nodes")
    firsts = keep(first_shingles(rows, common_classes(read), parts), "firsts")
    star = firsts.groupBy(F.col("shingle").alias("__s")).agg(F.min("id").alias("before"), F.max("id").alias("last")).where(F.col("before") != F.col("last"))
    pairs = keep(firsts.join(star, F.col("shingle") == F.col("__s")).where(F.col("before") != F.col("id")).select("before", "id").distinct(), "pairs")
    left, right = (node_of.select(F.col("id").alias(f"__{x}"), F.col("node").alias(x)) for x in "ab")
    chain = pairs.join(left, F.col("before") == F.col("__a")).join(right, F.col("id") == F.col("__b")).where("a <> b").select("a", "b").distinct()
    known = rooted(chain)
    regions = known.unionByName(known.select(F.col("root").alias("node"), "root").distinct())
    sizes = keep(regions.join(sets.where(F.col("id").isNotNull()).groupBy("id").agg(F.max("n").alias("n")), F.col("node") == F.col("id")).select(F.col("root").cast("string").alias("cell"), "id", "n"), "regions")
    items = rows.join(sizes.select("cell", F.col("id").alias("__id")).hint("merge"), F.col("id") == F.col("__id")).select("cell", "id", "text")
    links, open_ = linked(items, sizes, region)
    twice = named.groupBy("id").agg(F.count_distinct("print").alias("k"))  # one id, several texts
    same = nodes.withColumnRenamed("print", "__p").join(named.join(twice.where(F.col("k") > 1).withColumnRenamed("id", "__id"), F.col("id") == F.col("__id")).select("id", "print").distinct(), F.col("print") == F.col("__p"))
    extra = keep(same.where(F.col("node") != F.col("id")).select(F.col("id").alias("a"), F.col("node").alias("b")), "extra")
    if not extra.isEmpty():
        links, open_ = links.unionByName(extra), True
    roots = rooted(links) if open_ else links.select(F.col("a").alias("node"), F.col("b").alias("root"))
    final = nodes.join(roots.withColumnRenamed("node", "__n"), F.col("node") == F.col("__n"), "left").select(F.col("print").alias("__p"), F.coalesce("root", "node").alias("component"))
    got = sets.select("id", "n", "print").join(final, F.col("print") == F.col("__p"), "left")
    return got.select(F.col("id").alias(key), F.col("n").alias("n_shingles"), F.coalesce("component", "id").alias("component_id"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return joined(table(spark, sf_dir, "documents"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component the document of least id stays, and of rows that share this id the least text; rows without an id stay."""
    id_, nth = unused(docs.columns, "__id"), unused(docs.columns, "__nth")
    got = joined(docs).where(F.col("doc_id") == F.col("component_id")).select(F.col("doc_id").alias(id_)).distinct()
    kept = docs.where(F.col("doc_id").isNotNull()).join(got, F.col("doc_id") == F.col(id_)).drop(id_)
    order = Window.partitionBy("doc_id").orderBy(F.col("text").asc_nulls_last())
    one = kept.withColumn(nth, F.row_number().over(order)).where(F.col(nth) == 1).drop(nth)
    return one.unionByName(docs.where(F.col("doc_id").isNull()))


_UPPER = "".join(map(chr, range(65, 91)))
#: All pairs that share a shingle, counted one by one, and their components by recursion.
ORACLE = f"""
WITH RECURSIVE t AS MATERIALIZED (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{_UPPER}', '{_UPPER.lower()}'), '{WORD}') AS w FROM documents),
s AS MATERIALIZED (
  SELECT doc_id, CASE WHEN len(w) >= {WIDTH} THEN list_distinct(list_transform(range(1, len(w) - {WIDTH} + 2), lambda i: array_to_string(w[i : i + {WIDTH - 1}], ' ')))
    WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END AS shingles FROM t
), e AS MATERIALIZED (SELECT doc_id, len(shingles) AS n, unnest(shingles) AS shingle FROM s),
p AS MATERIALIZED (
  SELECT a.doc_id AS x, b.doc_id AS y FROM e a JOIN e b ON a.shingle = b.shingle AND a.doc_id < b.doc_id
  GROUP BY ALL HAVING 100 * count(*) >= {ALIKE} * (max(a.n) + max(b.n) - count(*))
), b AS MATERIALIZED (SELECT x, y FROM p UNION ALL SELECT y, x FROM p),
c(doc_id, component_id) USING KEY (doc_id) AS (
  SELECT doc_id, doc_id FROM s
  UNION SELECT b.y, min(c.component_id) FROM c JOIN b ON c.doc_id = b.x JOIN recurring.c r ON r.doc_id = b.y WHERE c.component_id < r.component_id GROUP BY b.y
)
SELECT doc_id, CAST(len(shingles) AS BIGINT) AS n_shingles, component_id FROM s JOIN c USING (doc_id)
"""
