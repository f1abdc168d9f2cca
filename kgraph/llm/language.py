"""Language-model scoring by cross-entropy difference.

Two bigram models, of the target (documents of label quality = 1) and of the background (all documents), share one
vocabulary, all words of the corpus, and one smoothing: a mixture of the pair's relative frequency, the word's and a
uniform share of 1 / WORDS. Words and pairs are known by 64-bit hashes, so their counts are exact but for chance
equality of two hashes, and the tables of counts grow with the corpus. A document's score is the mean over its tokens of
its loss under the target model less its loss under the background model; below 0, the document is nearer to the target.

No task holds a model. Documents lie in blocks by their ids; a block counts its words and pairs once and sends each
range of hashes (a bucket) the counts that fall there; the bucket adds up all blocks' counts and sends each block the
sums of what it has, in the same order; and the block scores its texts by these. Texts and counts travel compressed.

Edge cases: a null or empty text has no tokens and scores 0; the first token of a text is scored without its
neighbour; an empty target or corpus gives two models alike, all scores 0; repeated rows count and score, each.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass
from itertools import groupby
from operator import itemgetter

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from kgraph.llm.common import Ids, by_batches, keep, mixed, offsets, table, texts

#: The uniform share is one of WORDS; WORDS and PAIRS are also how many classes `tokens` tells apart.
WORDS, PAIRS = 1 << 16, 1 << 20
#: Shares of the pair's and the word's relative frequency; the rest is uniform.
OF_PAIR, OF_WORD = 0.55, 0.4
#: Bytes of text in a block, about.
BLOCK = 4 << 20

Counts = tuple[np.ndarray, ...]


def grams(cache: Ids, text: bytes) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of a text's words and of its pairs of neighbours."""
    ids = cache.array(text.lower().split())
    return ids, mixed(ids[:-1] * np.uint64(0x9E3779B97F4A7C15) + ids[1:])


def tokens(cache: Ids, text: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Classes of words and pairs; tests compare by them, scores don't use them."""
    ids, pairs = grams(cache, text)
    return (ids & np.uint64(WORDS - 1)).astype(np.intp), (pairs & np.uint64(PAIRS - 1)).astype(np.intp)


# ---- what travels -----------------------------------------------------------------------


def shut(*columns: np.ndarray) -> bytes:
    """Columns of equal length as compressed bytes, the first bytes of all numbers before the second ones."""
    raw = b"".join(c.view(np.uint8).reshape(len(c), c.itemsize).T.tobytes() for c in columns)
    return len(raw).to_bytes(8, "little") + pa.Codec("zstd").compress(raw, asbytes=True)


def opened(data: bytes, *kinds: type) -> list[np.ndarray]:
    size = int.from_bytes(data[:8], "little")
    raw = np.frombuffer(pa.Codec("zstd").decompress(data[8:], size, asbytes=True), np.uint8)
    widths = [np.dtype(k).itemsize for k in kinds]
    n, out, at = size // sum(widths), [], 0
    for k, w in zip(kinds, widths):
        out.append(np.ascontiguousarray(raw[at : at + n * w].reshape(w, n).T).reshape(-1).view(k))
        at += n * w
    return out


def blocked(key: Column, text: Column | None, blocks: int) -> Column:
    """The block of a row: by its id, so that labels meet it; rows without one by their text."""
    by = F.xxhash64(key) if text is None else F.when(key.isNull(), F.xxhash64(text)).otherwise(F.xxhash64(key))
    return F.pmod(by, F.lit(blocks)).cast("int").alias("block")


def packs(rows: DataFrame, what: int) -> DataFrame:
    """(block, what, part, data) from rows with a block: each batch's rows of one block as a compressed Arrow stream."""

    def make():
        def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
            of = batch.column("block").to_numpy()
            order = np.argsort(of, kind="stable")
            held, of = batch.drop_columns(["block"]).take(pa.array(order)), of[order]
            starts = np.flatnonzero(np.diff(of, prepend=-1))
            data = []
            for a, b in zip(starts, [*starts[1:], len(of)]):
                sink = pa.BufferOutputStream()
                with pa.ipc.new_stream(sink, held.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as out:
                    out.write_batch(held.slice(a, b - a))
                data.append(sink.getvalue().to_pybytes())
            n = len(starts)
            return pa.RecordBatch.from_arrays([pa.array(of[starts]), pa.array([what] * n, pa.int32()), pa.array([0] * n, pa.int32()), pa.array(data, pa.binary())], ["block", "what", "part", "data"])

        return kernel

    return by_batches(rows, "block int, what int, part int, data binary", make)


def unpacked(data: bytes) -> pa.RecordBatch:
    return pa.ipc.open_stream(data).read_next_batch()


def runs(batches: Iterable[pa.RecordBatch], by: str) -> Iterator[tuple[int, Iterator[dict]]]:
    """Rows in runs of equal `by`."""
    return groupby((row for b in batches for row in b.to_pylist()), itemgetter(by))


# ---- counting ---------------------------------------------------------------------------


def distinct(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct values, and where each value stands among them."""
    order = np.argsort(values)
    there = values[order]
    first = np.ones(len(there), bool)
    first[1:] = there[1:] != there[:-1]
    place = np.empty(len(there), np.intp)
    place[order] = np.cumsum(first) - 1
    return there[first], place


class Block:
    """The words and pairs of some texts: `words` and `pairs` are distinct and sorted, `w` and `p` say where each token's stand."""

    def __init__(self, cache: Ids, held: list[bytes]):
        got = [grams(cache, t) for t in held]
        self.lengths = np.array([len(w) for w, _ in got], np.int64)
        none = np.empty(0, np.uint64)
        self.words, self.w = distinct(np.concatenate([none, *(w for w, _ in got)]))
        self.pairs, self.p = distinct(np.concatenate([none, *(p for _, p in got)]))
        first = np.zeros(len(self.w), bool)
        self.starts = offsets(self.lengths)[:-1][self.lengths > 0]
        first[self.starts] = True
        self.right = np.flatnonzero(~first)  # tokens that have a left neighbour

    def counts(self, good: np.ndarray) -> tuple[Counts, Counts]:
        """Of words n, n_target, and the same as contexts (words with a right neighbour); of pairs n, n_target."""
        of_token = np.repeat(good, self.lengths)
        left, n = self.right - 1, len(self.words)
        count = lambda at, most: np.bincount(at, minlength=most).astype(np.uint32)
        words = count(self.w, n), count(self.w[of_token], n), count(self.w[left], n), count(self.w[left[of_token[left]]], n)
        return words, (count(self.p, len(self.pairs)), count(self.p[of_token[self.right]], len(self.pairs)))


def _ranges(sorted_: np.ndarray, buckets: int) -> np.ndarray:
    """Where each bucket's range of hashes begins and ends in sorted hashes."""
    return np.searchsorted((sorted_ >> np.uint64(32)) * np.uint64(buckets) >> np.uint64(32), np.arange(buckets + 1, dtype=np.uint64))


def counted(packed: DataFrame, buckets: int) -> DataFrame:
    """(bucket, block, words, pairs) from packs of labels (what = 0) and documents (1): each block's counts, by range of hashes."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = Ids()
        for block, rows in runs(batches, "block"):
            labels, held, good = [], [], []
            for row in rows:
                got = unpacked(row["data"])
                if row["what"] == 0:
                    labels.append(got.column("key"))
                else:
                    held += texts(got)
                    good.append(pc.is_in(got.column("key"), value_set=pa.chunked_array(labels, got.column("key").type)).to_numpy(zero_copy_only=False))
            if not held:
                continue
            b = Block(cache, held)
            words, pairs = b.counts(np.concatenate(good))
            w, p = _ranges(b.words, buckets), _ranges(b.pairs, buckets)
            some = np.flatnonzero((np.diff(w) > 0) | (np.diff(p) > 0)).tolist()
            cut = lambda keys, columns, at, k: shut(np.diff(keys[at[k] : at[k + 1]], prepend=np.uint64(0)), *(c[at[k] : at[k + 1]] for c in columns))
            columns = [pa.array(some, pa.int32()), pa.array([block] * len(some), pa.int32()), pa.array([cut(b.words, words, w, k) for k in some], pa.binary()), pa.array([cut(b.pairs, pairs, p, k) for k in some], pa.binary())]
            yield pa.RecordBatch.from_arrays(columns, ["bucket", "block", "words", "pairs"])

    dealt = packed.repartition("block").sortWithinPartitions("block", "what")
    return dealt.mapInArrow(count, "bucket int, block int, words binary, pairs binary")


def _added(parts: list[list[np.ndarray]]) -> tuple[list[bytes], Counts]:
    """For each block's (differences of hashes, counts...), the sums over all blocks in the block's order; and the sums of all distinct hashes."""
    keys = np.concatenate([np.cumsum(p[0], dtype=np.uint64) for p in parts])
    _, place = distinct(keys)
    sums = tuple(np.bincount(place, weights=np.concatenate([p[c] for p in parts])).astype(np.int64) for c in range(1, len(parts[0])))
    at = offsets([len(p[0]) for p in parts])
    return [shut(*(s[place[a:b]] for s in sums)) for a, b in zip(at, at[1:])], sums


def summed(counts: DataFrame) -> DataFrame:
    """(block, what = 0, part, words, pairs, n, n_target) from blocks' counts: sums over the corpus of what a block has in a bucket (part); n and n_target are the bucket's words, on one row of it."""

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for bucket, rows in runs(batches, "bucket"):
            rows = list(rows)
            words, sums = _added([opened(r["words"], np.uint64, *[np.uint32] * 4) for r in rows])
            pairs, _ = _added([opened(r["pairs"], np.uint64, np.uint32, np.uint32) for r in rows])
            same, once = [0] * len(rows), [0] * (len(rows) - 1)
            columns = [pa.array([r["block"] for r in rows], pa.int32()), pa.array(same, pa.int32()), pa.array([bucket] * len(rows), pa.int32()), pa.array(words, pa.binary()), pa.array(pairs, pa.binary()), *(pa.array([int(s.sum()), *once], pa.int64()) for s in sums[:2])]
            yield pa.RecordBatch.from_arrays(columns, ["block", "what", "part", "words", "pairs", "n", "n_target"])

    dealt = counts.repartition("bucket").sortWithinPartitions("bucket")
    return dealt.mapInArrow(add, "block int, what int, part int, words binary, pairs binary, n bigint, n_target bigint")


@dataclass
class Models:
    """Both models' sums as each block of the corpus needs them, and their numbers of words."""

    sums: DataFrame
    blocks: int
    n: int
    n_target: int


def trained(docs: DataFrame, labels: DataFrame) -> Models:
    """The models of a corpus (doc_id, text). Three sums come to the driver, whatever the corpus."""
    size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    least = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    blocks = max(least, -(-size // BLOCK))
    good = labels.where((F.col("quality") == 1) & F.col("doc_id").isNotNull()).select(F.col("doc_id").cast(dict(docs.dtypes)["doc_id"]).alias("key"))
    held = docs.select(F.col("doc_id").alias("key"), "text", blocked(F.col("doc_id"), F.col("text"), blocks))
    packed = packs(good.select("key", blocked(F.col("key"), None, blocks)), 0).unionByName(packs(held, 1))
    sums = keep(summed(counted(packed, max(least, blocks // 8))), "sums")
    n, n_target = sums.agg(F.sum("n"), F.sum("n_target")).first()
    return Models(sums, blocks, n or 0, n_target or 0)


# ---- scoring ----------------------------------------------------------------------------


def _losses(b: Block, words: Counts, pairs: np.ndarray, n: int) -> np.ndarray:
    """Each text's summed loss in nats, from the sums (counts, contexts) of its words and of its pairs."""
    count, contexts = words
    p = (OF_WORD * count / max(1, n) + (1 - OF_PAIR - OF_WORD) / WORDS)[b.w]
    p[b.right] += OF_PAIR * pairs[b.p] / np.maximum(contexts, 1)[b.w[b.right - 1]]
    out = np.zeros(len(b.lengths))
    if len(b.starts):
        out[b.lengths > 0] = -np.add.reduceat(np.log(p), b.starts)
    return out


def scored(docs: DataFrame, models: Models, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, n_tokens, target_loss, background_loss, score) of the corpus that the models are of: losses are means a token."""
    rows = docs.select(F.col(key).alias("key"), F.col(text).alias("text"), blocked(F.col(key), F.col(text), models.blocks))
    kind = dict(rows.dtypes)["key"]
    n, n_target = models.n, models.n_target

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = Ids()
        for _, got in runs(batches, "block"):
            words, pairs, keys, held = [], [], [], []
            for row in got:
                if row["what"] == 0:
                    words.append(opened(row["words"], *[np.int64] * 4))
                    pairs.append(opened(row["pairs"], *[np.int64] * 2))
                else:
                    batch = unpacked(row["data"])
                    keys.append(batch.column("key"))
                    held += texts(batch)
            if not held:
                continue
            b = Block(cache, held)
            joined = lambda parts, width: [np.concatenate(c) for c in zip(*parts)] if parts else [np.empty(0, np.int64)] * width
            w, p = joined(words, 4), joined(pairs, 2)
            if len(w[0]) != len(b.words) or len(p[0]) != len(b.pairs):
                raise ValueError("only the corpus that the models are of can be scored")
            background = _losses(b, (w[0], w[2]), p[0], n)
            target = _losses(b, (w[1], w[3]), p[1], n_target) if n_target else background
            background, target = (x / np.maximum(b.lengths, 1) for x in (background, target))
            yield pa.RecordBatch.from_arrays([pa.concat_arrays(keys), *map(pa.array, (b.lengths, target, background, target - background))], ["key", "n_tokens", "target_loss", "background_loss", "score"])

    both = models.sums.drop("n", "n_target").unionByName(packs(rows, 1), allowMissingColumns=True)
    dealt = both.repartition("block").sortWithinPartitions("block", "what", "part")
    return dealt.mapInArrow(score, f"key {kind}, n_tokens bigint, target_loss double, background_loss double, score double").withColumnRenamed("key", key)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return scored(docs, trained(docs, table(spark, sf_dir, "labels")))
