"""SentencePiece encoding and decoding with the N best segmentations.

A text is cut wherever no piece of the vocabulary can reach across, so that the piece lattice is a chain of small
lattices and the N best of the whole are made from the N best of its links. In each link a forward Viterbi pass
gives the best score up to every position; these scores are exact heuristics for an A* search from the end, which
therefore pops complete segmentations best first; it runs in links whose second best can be among the text's n best, the best alone
comes from the forward pass. Links recur, so their results are remembered, within a bound. The vocabulary file is read by the
driver, and its bytes go to the tasks as a broadcast.

Scores are the vocabulary's; a character without a piece costs UNKNOWN below the lowest of them and is spelled by its bytes.
Ties go to longer last pieces, then to earlier links. Decoding joins the pieces' bytes and drops the leading blank.

Edge cases: null and empty texts have no pieces, a score of 0 and themselves as their decoding; a text that holds
the blank mark U+2581 itself decodes to one with blanks, and is said not to round-trip; texts are encoded whole;
repeated rows are encoded alike; a link of any length costs memory in proportion to its length.
"""

from __future__ import annotations

import heapq
import re
from collections.abc import Iterable, Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kgraph.llm.common import by_batches, offsets, table

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
BLANK = "▁"
UNKNOWN = 10.0
N_BEST = 4
#: Links that a task remembers.
REMEMBERED = 450_000
#: Links up to this length are segmented abreast, so many at once.
SHORT, ABREAST = 40, 8_192

Paths = list[tuple[float, tuple[int, ...]]]


class Vocabulary:
    """Pieces with their scores, ids and bytes, read from a model file or its bytes."""

    def __init__(self, source: str | bytes = MODEL):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(**({"model_file": source} if isinstance(source, str) else {"model_proto": source}))
        self.ids: dict[str, tuple[int, float]] = {}
        self.bytes_of: list[bytes] = []
        self.byte_ids = [-1] * 256
        for i in range(model.vocab_size()):
            piece = model.id_to_piece(i)
            if model.is_byte(i):
                self.byte_ids[int(piece[1:-1], 16)] = i
                self.bytes_of.append(bytes([int(piece[1:-1], 16)]))
            elif model.is_control(i) or model.is_unknown(i) or model.is_unused(i):
                self.bytes_of.append(b"")
            else:
                self.ids[piece] = i, model.get_score(i)
                self.bytes_of.append(piece.replace(BLANK, " ").encode())
        self.unk = model.unk_id()
        self.low = min((s for _, s in self.ids.values()), default=0.0) if not self.ids else min(s for _, s in self.ids.values() if s > -1e8) - UNKNOWN
        self.longest = max(map(len, self.ids), default=1)
        inside = {a + b for p in self.ids for a, b in zip(p, p[1:])}
        self.inside, self.firsts = inside, {p[0] for p in self.ids}
        self.heads = {p[:k] for p in self.ids for k in range(1, len(p) + 1)}

    def unknown(self, char: str) -> tuple[int, ...]:
        got = tuple(self.byte_ids[b] for b in char.encode("utf-8", "surrogatepass"))
        return got if min(got) >= 0 else (self.unk,)


class PieceTable:
    """Hashes of pieces -> ids and scores, for arrays of substrings at once. Two hash tables, the second for what the first has no room for."""

    STEP = np.uint64(0x9E3779B97F4A7C15)
    BITS = 20

    def __init__(self, ids: dict[str, tuple[int, float]]):
        self.tables: list[tuple[np.ndarray, np.ndarray]] = []
        self.scores = np.zeros(max((i for i, _ in ids.values()), default=0) + 1)
        left = []
        for piece, (i, score) in ids.items():
            self.scores[i] = score
            h = 0
            for c in piece:
                h = (h * int(self.STEP) + ord(c) + 1) & 0xFFFFFFFFFFFFFFFF
            left.append((h, i))
        if len({h for h, _ in left}) < len(left):
            raise ValueError("two pieces have one hash")
        while left:
            keys, values, rest = np.zeros(1 << self.BITS, np.uint64), np.full(1 << self.BITS, -1, np.int32), []
            for h, i in left:
                at = int(self.slot(np.array([h], np.uint64), len(self.tables))[0])
                if values[at] < 0:
                    keys[at], values[at] = h, i
                else:
                    rest.append((h, i))
            self.tables.append((keys, values))
            left = rest

    def slot(self, h: np.ndarray, table: int) -> np.ndarray:
        return ((h * np.uint64(0xD6E8FEB86659FD93 + 2 * table)) >> np.uint64(64 - self.BITS)).astype(np.intp)

    def find(self, h: np.ndarray) -> np.ndarray:
        """The piece of each hash, or -1."""
        out = np.full(len(h), -1, np.int32)
        open_ = np.arange(len(h))
        for k, (keys, values) in enumerate(self.tables):
            at = self.slot(h[open_], k)
            held = values[at]
            hit = (keys[at] == h[open_]) & (held >= 0)
            out[open_[hit]] = held[hit]
            open_ = open_[~hit & (held >= 0)]  # only where another piece has the place can a later table hold this one
            if not len(open_):
                break
        return out


class Encoder:
    """Remembers, for each link: its number; by number, the best score, what the second best loses (inf: there is none), the best ids as bytes, and whether they decode to the link."""

    def __init__(self, vocabulary: Vocabulary, n: int = N_BEST):
        self.v, self.n = vocabulary, n
        self.table = PieceTable(vocabulary.ids)
        self.more: dict[str, Paths] = {}
        self.spellings: pa.Array | None = None
        self.forget()
        # a link: blanks and what follows up to a blank, or one character that is in no longer piece
        crossing = any(BLANK in p[1:] and p.strip(BLANK) for p in self.v.ids)
        alone = "".join(re.escape(c) for c in "\n\t\r" if not any(c in x for x in self.v.inside))
        self.links = re.compile(rf"[{alone}]|{BLANK}*[^{BLANK}{alone}]+|{BLANK}+" if alone else rf"{BLANK}*[^{BLANK}]+|{BLANK}+", re.S) if not crossing else re.compile(".+", re.S)

    def forget(self) -> None:
        self.number: dict[str, int] = {}
        self.top, self.loss = np.empty(1024), np.empty(1024)
        self.fits = np.empty(1024, bool)
        self.ids: list[bytes] = []

    def lattice(self, link: str) -> tuple[list[float], list[list[tuple[int, float, tuple[int, ...]]]]]:
        """The best score up to each position; for each position the arcs that end there, longest first."""
        ids, heads, n = self.v.ids, self.v.heads, len(link)
        arcs: list[list[tuple[int, float, tuple[int, ...]]]] = [[] for _ in range(n + 1)]
        best = [0.0] + [-1e300] * n
        for i in range(n):
            at, single = best[i], False
            for j in range(i + 1, min(n, i + self.v.longest) + 1):
                part = link[i:j]
                if part not in heads:
                    break
                if part in ids:
                    k, s = ids[part]
                    arcs[j].append((i, s, (k,)))
                    if at + s > best[j]:
                        best[j] = at + s
                    single = single or j == i + 1
            if not single:
                arcs[i + 1].append((i, self.v.low, self.v.unknown(link[i])))
                best[i + 1] = max(best[i + 1], at + self.v.low)
        return best, arcs

    def paths(self, link: str, n: int | None = None) -> Paths:
        """The n best segmentations of one link: A* from its end."""
        n = n or self.n
        best, arcs = self.lattice(link)
        heap, count, out = [(-best[-1], 0, len(link), 0.0, None)], 0, []
        while heap and len(out) < n:
            _, _, at, done, tail = heapq.heappop(heap)
            if at == 0:
                path = []
                while tail:
                    path.extend(tail[0])
                    tail = tail[1]
                out.append((done, tuple(path)))
                continue
            for i, s, ids in arcs[at]:
                count += 1
                heapq.heappush(heap, (-(best[i] + s + done), count, i, s + done, (ids, tail)))
        return out

    def first(self, link: str) -> tuple[float, float, tuple[int, ...]]:
        """Best score, what the second best loses, and the best ids."""
        self.learn([link])
        k = self.number[link]
        return float(self.top[k]), float(self.loss[k]), tuple(np.frombuffer(self.ids[k], np.int32).tolist())

    def learn(self, links: Iterable[str]) -> None:
        """Remembers the links that are new: short ones by length, all of one length at once; long ones each."""
        fresh = {x for x in links if x not in self.number}
        by_length: dict[int, list[str]] = {}
        for x in fresh:
            by_length.setdefault(len(x), []).append(x)
        for n, some in by_length.items():
            for a in range(0, len(some), ABREAST):
                part = some[a : a + ABREAST]
                if n > SHORT:
                    found = [self._one(x) for x in part]
                    top, loss, ids = np.array([f[0] for f in found]), np.array([f[1] for f in found]), [f[2] for f in found]
                    plain = np.zeros(len(part), bool)
                else:
                    top, loss, ids, plain = self._many(part, n)
                start = len(self.ids)
                while len(self.top) < start + len(part):
                    self.top, self.loss, self.fits = (np.concatenate([x, np.empty_like(x)]) for x in (self.top, self.loss, self.fits))
                self.top[start : start + len(part)], self.loss[start : start + len(part)] = top, loss
                self.number.update(zip(part, range(start, start + len(part))))
                self.ids += ids
                # pieces tile a link; only characters that are spelled by bytes could fail to come back
                self.fits[start : start + len(part)] = plain
                for k in np.flatnonzero(~plain).tolist():
                    got = b"".join([self.v.bytes_of[j] for j in memoryview(ids[k]).cast("i")])
                    self.fits[start + k] = got == part[k].replace(BLANK, " ").encode("utf-8", "surrogatepass")

    def _many(self, links: list[str], n: int) -> tuple[np.ndarray, np.ndarray, list[bytes], np.ndarray]:
        """Forward and backward Viterbi of links of length n, abreast; also tells which need vocabulary pieces only."""
        m = len(links)
        points = np.frombuffer("".join(links).encode("utf-32-le", "surrogatepass"), np.uint32).reshape(m, n).T.astype(np.uint64) + np.uint64(1)
        best = np.full((n + 1, m), -1e300)
        best[0] = 0
        arcs: dict[tuple[int, int], tuple[np.ndarray, np.ndarray]] = {}
        low = self.v.low
        for i in range(n):
            h = np.zeros(m, np.uint64)
            for j in range(i + 1, min(n, i + self.v.longest) + 1):
                h = h * PieceTable.STEP + points[j - 1]
                piece = self.table.find(h)
                known = piece >= 0
                if j == i + 1:
                    score = np.where(known, self.table.scores[piece], low)
                elif known.any():
                    score = np.where(known, self.table.scores[piece], -1e300)
                else:
                    continue
                arcs[i, j] = piece, score
                best[j] = np.maximum(best[j], best[i] + score)
        back = np.full((n + 1, m), -1e300)
        back[n] = 0
        for i in range(n - 1, -1, -1):
            for j in range(i + 1, min(n, i + self.v.longest) + 1):
                if (i, j) in arcs:
                    back[i] = np.maximum(back[i], arcs[i, j][1] + back[j])
        on = np.zeros((n + 1, m), bool)  # positions of the best path
        on[n] = True
        second = np.full(m, -1e300)
        taken = np.full((n, m), -2, np.int32)  # the piece that starts at a position of the path; -1: none but the character
        for j in range(n, 0, -1):
            open_ = on[j].copy()
            for i in range(max(0, j - self.v.longest), j):
                if (i, j) not in arcs:
                    continue
                piece, score = arcs[i, j]
                there = score > -1e299
                chosen = open_ & there & (best[i] + score == best[j])
                open_ &= ~chosen
                on[i] |= chosen
                taken[i] = np.where(chosen, piece, taken[i])
                second = np.maximum(second, np.where(chosen | ~there, -1e300, best[i] + score + back[j]))
        loss = np.where(second > -1e299, best[n] - second, np.inf)
        flat = taken.T
        used = flat > -2
        ends = np.cumsum(used.sum(axis=1)) * 4
        values = flat[used]
        if (values >= 0).all():
            data, a = values.tobytes(), 0
            ids = []
            for b in ends.tolist():
                ids.append(data[a:b])
                a = b
        else:
            ids = [b"".join(np.array(self.v.unknown(link[i]) if k == -1 else (k,), np.int32).tobytes() for i, k in enumerate(row) if k > -2) for link, row in zip(links, flat.tolist())]
        return best[n], loss, ids, (flat != -1).all(axis=1)

    def _one(self, link: str) -> tuple[float, float, bytes]:
        best, arcs = self.lattice(link)
        n = len(link)
        back = [-1e300] * n + [0.0]  # best score from a position to the end
        for j in range(n, 0, -1):
            if back[j] > -1e299:
                for i, s, _ in arcs[j]:
                    if back[j] + s > back[i]:
                        back[i] = back[j] + s
        path, at, used = [], n, set()
        while at:
            i, s, ids = next(a for a in arcs[at] if best[a[0]] + a[1] == best[at])
            path.append(ids)
            used.add((i, at))
            at = i
        top = best[n]
        second = max((best[i] + s + back[j] for j in range(1, n + 1) for i, s, _ in arcs[j] if (i, j) not in used), default=-1e300)
        return top, top - second if second > -1e299 else float("inf"), np.array(list(chain.from_iterable(reversed(path))), np.int32).tobytes()

    def all(self, link: str) -> Paths:
        if (got := self.more.get(link)) is None:
            if len(self.more) >= REMEMBERED // 10:
                self.more.clear()
            got = self.more[link] = self.paths(link)
        return got

    def normal(self, text: str) -> str:
        return (BLANK + text).replace(" ", BLANK) if text else ""

    def encode_all(self, texts: list[str]) -> list[tuple[list[float], bytes, bool, list[dict[int, tuple[int, ...]]], list[int]]]:
        """For each text: the n best scores, the best ids as int32 bytes, whether they decode to it, and for each of the n best the links that differ from the best, with their ids; and the links' numbers."""
        if len(self.number) >= REMEMBERED:
            self.forget()
        cut = [self.links.findall(self.normal(t)) for t in texts]
        self.learn(set(chain.from_iterable(cut)))
        out = []
        for text, links in zip(texts, cut):
            at = list(map(self.number.__getitem__, links))
            k = np.array(at, np.intp)
            loss = self.loss[k]
            # a segmentation among the n best differs from the best only in links of the n - 1 least second losses
            want = self.n - 1
            few = np.flatnonzero(loss <= (np.partition(loss, want - 1)[want - 1] if 0 < want < len(loss) else np.inf))
            few = few[np.isfinite(loss[few])]
            few = few[np.argsort(loss[few], kind="stable")][:want]
            lists: list[tuple[float, dict[int, tuple[int, ...]]]] = [(0.0, {})]
            for p in few.tolist():
                options = self.all(links[p])
                top = options[0][0]
                joined = ((less + top - s, changes if not r else changes | {p: ids}) for less, changes in lists for r, (s, ids) in enumerate(options))
                lists = heapq.nsmallest(self.n, joined, key=lambda x: x[0])
            score = float(self.top[k].sum())
            fine = bool(self.fits[k].all()) and BLANK not in text
            out.append(([score - less for less, _ in lists], b"".join(map(self.ids.__getitem__, at)), fine, [c for _, c in lists], at))
        return out

    def packed(self, changes: list[dict[int, tuple[int, ...]]], at: list[int]) -> list[bytes]:
        """The ids of segmentations that differ from the best in some links, as int32 bytes."""
        best, out = list(map(self.ids.__getitem__, at)), []
        for c in changes:
            parts = best.copy() if c else best
            for p, ids in c.items():
                parts[p] = np.array(ids, np.int32).tobytes()
            out.append(b"".join(parts))
        return out

    def spelled(self, changes: dict[int, tuple[int, ...]], at: list[int]) -> tuple[int, ...]:
        """The ids of a segmentation that differs from the best in some links."""
        return tuple(chain.from_iterable(changes[p] if p in changes else np.frombuffer(self.ids[k], np.int32).tolist() for p, k in enumerate(at)))

    def encode(self, text: str) -> Paths:
        """The n best segmentations of a text, best first."""
        scores, _, _, changes, at = self.encode_all([text])[0]
        return [(s, self.spelled(c, at)) for s, c in zip(scores, changes)]

    def decode_all(self, ids: np.ndarray, at: np.ndarray) -> list[bytes]:
        """The texts, as UTF-8, of runs of ids that begin and end at `at`."""
        if self.spellings is None:
            self.spellings = pa.array(self.v.bytes_of, pa.large_binary())
        got = self.spellings.take(pa.array(ids))
        if not len(got):
            return [b""] * (len(at) - 1)
        ends = np.frombuffer(got.buffers()[1], np.int64)[at]
        data = memoryview(got.buffers()[2] or b"")
        return [bytes(data[a:b]).removeprefix(b" ") for a, b in zip(ends, ends[1:])]

    def decode(self, ids) -> str:
        text = b"".join(map(self.v.bytes_of.__getitem__, ids)).decode("utf-8", "replace")
        return text[1:] if text.startswith(" ") else text


def portions(texts: list[str], most: int = 1 << 21) -> Iterator[list[str]]:
    """Runs of texts of about `most` characters together."""
    part, size = [], 0
    for t in texts:
        part.append(t)
        size += len(t)
        if size >= most:
            yield part
            part, size = [], 0
    if part:
        yield part


def sent(spark: SparkSession, path: str) -> Broadcast[bytes]:
    """The vocabulary file's bytes, from the driver to all tasks."""
    with open(path, "rb") as file:
        return spark.sparkContext.broadcast(file.read())


def encoded(docs: DataFrame, key: str = "doc_id", text: str = "text", n: int = N_BEST, model: str = MODEL, alternatives: bool = False) -> DataFrame:
    """(key, ids, score, scores, round_trip): ids of the best segmentation, scores of the n best. With alternatives, also n_best: an array of the n best segmentations' ids.

    round_trip: whether what is returned, the best or all of the n best, was decoded to the whole text each time.
    """
    rows = docs.select(F.col(key).alias("key"), F.col(text).alias("text"))
    kind, held = dict(rows.dtypes)["key"], sent(docs.sparkSession, model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder(Vocabulary(held.value), n)
        for batch in batches:
            done = 0
            for part in portions([t or "" for t in batch.column("text").to_pylist()]):
                best, scores, more, same = [], [], [], []
                for t, (got, ids, _, changes, at) in zip(part, encoder.encode_all(part)):
                    some = encoder.packed(changes, at) if alternatives else [ids]
                    run_of = np.frombuffer(b"".join(some), np.int32)
                    whole = t.encode()
                    same.append(all(back == whole for back in encoder.decode_all(run_of, offsets([len(s) // 4 for s in some]))))
                    best.append(ids)
                    scores.append(got)
                    more.append(some)
                flat = lambda parts: pa.ListArray.from_arrays(pa.array(offsets([len(b) // 4 for b in parts])), pa.array(np.frombuffer(b"".join(parts), np.int32)))
                columns = [batch.column("key").slice(done, len(part)), flat(best), pa.array([s[0] for s in scores]), pa.array(scores, pa.list_(pa.float64())), pa.array(same)]
                names = ["key", "ids", "score", "scores", "round_trip"]
                if alternatives:
                    columns.append(pa.ListArray.from_arrays(pa.array(offsets([len(m) for m in more])), flat(list(chain.from_iterable(more)))))
                    names.append("n_best")
                done += len(part)
                yield pa.RecordBatch.from_arrays(columns, names)

    extra = ", n_best array<array<int>>" if alternatives else ""
    return rows.mapInArrow(run, f"key {kind}, ids array<int>, score double, scores array<double>, round_trip boolean{extra}").withColumnRenamed("key", key)


def decoded(rows: DataFrame, key: str = "doc_id", ids: str = "ids", model: str = MODEL) -> DataFrame:
    """(key, text) from arrays of ids; null ids give an empty text."""
    got = rows.select(F.col(key).alias("key"), F.col(ids).alias("ids"))
    kind, held = dict(got.dtypes)["key"], sent(rows.sparkSession, model)

    def make():
        encoder = Encoder(Vocabulary(held.value))

        def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
            runs = [np.array(i or (), np.int32) for i in batch.column("ids").to_pylist()]
            back = encoder.decode_all(np.concatenate(runs), offsets([len(r) for r in runs]))
            return pa.RecordBatch.from_arrays([batch.column("key"), pa.array([b.decode("utf-8", "replace") for b in back], pa.string())], ["key", "text"])

        return kernel

    return by_batches(got, f"key {kind}, text string", make).withColumnRenamed("key", key)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All n best segmentations are spelled, decoded and compared with the text; their ids are returned as hashes."""
    got = encoded(table(spark, sf_dir, "documents"), alternatives=True)
    return got.select("doc_id", F.size("ids").cast("bigint").alias("n_pieces"), "score", "scores", F.xxhash64("ids").alias("ids_hash"), "round_trip", F.xxhash64("n_best").alias("n_best_hash"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """What a trainer reads: each document's ids."""
    got = encoded(docs)
    return got.select("doc_id", "ids", F.size("ids").cast("bigint").alias("n_pieces"), "score")
