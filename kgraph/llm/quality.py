"""Quality rules: base counts of every text, then a hashed n-gram log-likelihood ratio with a fixed threshold.

The ratio compares two multinomials over hash buckets of one-word and two-word grams: the trusted target
(documents that `trusted` names) and the raw corpus (all documents). A document's score is the mean of its
grams' log ratios. Log ratios are held as whole millionths, so that a score doesn't depend on any order of
summation. All of it is SQL functions; the only thing that comes to the driver is two counts a bucket.

Edge cases: a null text counts as empty; a document of no grams scores 0; fewer than 10 words fail the base
rules; repeated rows are judged alike, each; an empty corpus or an empty target gives weights of 0, so that
only the base rules decide. Extra columns pass through `judged` untouched.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from kgraph.llm.common import WORD, forget, keep, let, table, unused, words_of

#: Fixed value: characters that count as symbols.
SYMBOLS = r"[#*$%&|<>]"
BUCKETS = 16_384
#: Mean log ratio, in millionths, from which a document is kept.
THRESHOLD = -120_000
SMOOTHING = 1.0
#: Ids that may be broadcast: some 30 MB of them, as Spark holds them.
SENT = 400_000
#: The column of judgements, or a longer name where the documents have one like it.
OWN = "__quality"


def _repeated_words(hashes: Column, n: Column) -> Column:
    """Words that lie in a 5-word window found twice or more. hashes: of the words; n: how many."""
    spans = F.when(n >= 5, F.transform(F.sequence(F.lit(0), n - 5), lambda i: F.xxhash64(*[F.get(hashes, i + k) for k in range(5)]))).otherwise(F.array().cast("array<bigint>"))

    def covered(starts: Column) -> Column:
        return F.aggregate(
            starts,
            F.struct(F.lit(0).alias("sum"), F.lit(-5).alias("last")),
            lambda a, s: F.struct((a["sum"] + F.least(F.lit(5), s - a["last"])).alias("sum"), s.alias("last")),
            lambda a: a["sum"],
        )

    def twice(s: Column) -> Column:
        """Starts of the windows whose hash stands next to an equal one in the sorted array s."""
        hit = F.filter(
            F.transform(s, lambda x, j: F.when((F.coalesce(F.get(s, j - 1)["h"] == x["h"], F.lit(False))) | (F.coalesce(F.get(s, j + 1)["h"] == x["h"], F.lit(False))), x["i"])),
            lambda i: i.isNotNull(),
        )
        return F.array_sort(hit)

    def of(w: Column) -> Column:
        ordered = F.array_sort(F.transform(w, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
        return F.when(F.size(F.array_distinct(w)) == F.size(w), F.lit(0)).otherwise(covered(let(ordered, twice)))

    return let(spans, of)


def _grams(hashes: Column, n: Column, buckets: int) -> Column:
    """The bucket of each word and of each pair of neighbours."""
    ones = F.transform(hashes, lambda h: F.pmod(h, F.lit(buckets)).cast("int"))
    twos = F.zip_with(hashes, F.slice(hashes, F.lit(2), F.greatest(n - 1, F.lit(0))), lambda a, b: F.pmod(F.xxhash64(a, b), F.lit(buckets)).cast("int"))
    return F.concat(ones, F.when(n >= 2, F.slice(twos, F.lit(1), n - 1)).otherwise(F.array().cast("array<int>")))


def _hashes(words: Column) -> Column:
    return F.transform(words, lambda w: F.xxhash64(w))


def bucket_counts(texts: DataFrame, raw: Column, target: Column, buckets: int = BUCKETS) -> DataFrame:
    """(bucket, raw, target): how often each bucket occurs in the texts for which raw holds, and in those for which target does."""
    grams = let(_hashes(words_of(F.col("text"))), lambda h: _grams(h, F.size(h), buckets))
    n = lambda of: F.count(F.when(F.col(of), 1)).alias(of)
    return texts.select(raw.alias("raw"), target.alias("target"), F.explode(grams).alias("bucket")).groupBy("bucket").agg(n("raw"), n("target"))


def log_ratios(counts: DataFrame, buckets: int = BUCKETS, smoothing: float = SMOOTHING) -> list[int]:
    """One weight a bucket, in millionths. At most `buckets` rows come to the driver, whatever the corpus."""
    import math

    rows = {r["bucket"]: (r["raw"], r["target"]) for r in counts.groupBy("bucket").agg(F.sum("raw").alias("raw"), F.sum("target").alias("target")).collect()}
    raw, target = sum(r for r, _ in rows.values()), sum(t for _, t in rows.values())
    if not target:
        return [0] * buckets
    floor = lambda total: total + smoothing * buckets
    return [round(1e6 * (math.log((t + smoothing) / floor(target)) - math.log((r + smoothing) / floor(raw)))) for r, t in (rows.get(b, (0, 0)) for b in range(buckets))]


def measured(text: Column, weights: list[int]) -> Column:
    """A struct of the base counts and the score of one text."""
    value = F.coalesce(text, F.lit(""))
    table_ = F.split(F.lit(",".join(map(str, weights))), ",").cast("array<bigint>")

    def of(words: Column) -> Column:
        def rest(h: Column) -> Column:
            n = F.size(h)
            total = let(_grams(h, n, len(weights)), lambda g: F.aggregate(g, F.lit(0).cast("bigint"), lambda a, b: a + F.get(table_, b)))
            return F.struct(_repeated_words(h, n).cast("bigint").alias("n_repeat_words"), total.alias("total"))

        return let(
            _hashes(words),
            lambda h: F.struct(F.size(words).cast("bigint").alias("n_words"), F.length(F.array_join(words, "")).cast("bigint").alias("word_chars"), rest(h).alias("rest")),
        )

    lines = F.filter(F.split(value, "\n"), lambda x: F.length(F.regexp_replace(x, r"^[\x20\x09-\x0D]+", "")) > 0)
    return F.struct(
        let(words_of(text), of).alias("w"),
        F.regexp_count(value, F.lit(SYMBOLS)).cast("bigint").alias("n_symbols"),
        let(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("bigint").alias("n_dup_lines"),
    )


def judged(docs: DataFrame, weights: list[int], text: str = "text", threshold: int = THRESHOLD, own: str = OWN) -> DataFrame:
    """docs with a struct column `own`: the base counts, base_failed, score (mean millionths) and kept."""
    m = docs.withColumn(own, measured(F.col(text), weights))
    w, rest = F.col(f"{own}.w"), F.col(f"{own}.w.rest")
    n, repeated = w["n_words"], rest["n_repeat_words"]
    failed = (n < 10) | (100 * repeated > 20 * n)
    grams = F.greatest(2 * n - 1, F.lit(1))
    return m.withColumn(
        own,
        F.struct(
            n.alias("n_words"), w["word_chars"].alias("word_chars"), F.col(f"{own}.n_symbols").alias("n_symbols"), F.col(f"{own}.n_dup_lines").alias("n_dup_lines"),
            repeated.alias("n_repeat_words"), failed.alias("base_failed"), (rest["total"] / grams / 1e6).alias("score"), (~failed & (rest["total"] >= threshold * grams)).alias("kept"),
        ),
    )


def trained(docs: DataFrame, labels: DataFrame, buckets: int = BUCKETS) -> list[int]:
    """Weights with the documents of label quality = 1 as the target.

    Up to SENT ids of the target go to all tasks, and one pass over the texts, where they are read, counts both sides. More ids
    don't: then all texts are counted where they are read, and those of the target again after a join, before which
    Spark filters the scan by the ids that occur.
    """
    good = keep(labels.where((F.col("quality") == 1) & F.col("doc_id").isNotNull()).select(F.col("doc_id").alias("__good")).distinct(), "good")
    texts, yes, no = docs.select("doc_id", "text"), F.lit(True), F.lit(False)
    if good.count() <= SENT:
        both = texts.join(F.broadcast(good), F.col("doc_id") == F.col("__good"), "left")
        counts = bucket_counts(both, yes, F.col("__good").isNotNull(), buckets)
    else:
        target = texts.join(good, F.col("doc_id") == F.col("__good"), "left_semi")
        counts = bucket_counts(texts, yes, no, buckets).unionByName(bucket_counts(target, no, yes, buckets))
    weights = log_ratios(counts, buckets)
    forget(good)
    return weights


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    got = judged(docs.select("doc_id", "text"), trained(docs, table(spark, sf_dir, "labels")))
    return got.select("doc_id", *[f"{OWN}.{c}" for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "score")])


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that the rules keep, as they are."""
    own = unused(docs.columns, OWN)
    return judged(docs, trained(docs, table(spark, sf_dir, "labels")), own=own).where(F.col(f"{own}.kept")).drop(own)


def base_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The base counts alone, which SQL can say: the query's other columns hang on Spark's hash function."""
    got = judged(table(spark, sf_dir, "documents").select("doc_id", "text"), [0])
    return got.select("doc_id", *[f"{OWN}.{c}" for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed")])


BASE_ORACLE = rf"""
WITH d AS MATERIALIZED (SELECT doc_id, t, regexp_extract_all(t, '{WORD}') AS w, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '{WORD}')) AS lines FROM (SELECT doc_id, coalesce(text, '') AS t FROM documents)),
s AS (SELECT doc_id, i, array_to_string(w[i : i + 4], ' ') AS span FROM (SELECT doc_id, w, unnest(range(1, len(w) - 3)) AS i FROM d WHERE len(w) >= 5)),
m AS (SELECT doc_id, i FROM s QUALIFY count(*) OVER (PARTITION BY doc_id, span) > 1),
r AS (SELECT doc_id, count(DISTINCT i + k) AS n FROM m, unnest([0, 1, 2, 3, 4]) AS u(k) GROUP BY doc_id),
c AS (
  SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(length(array_to_string(w, '')) AS BIGINT) AS word_chars, CAST(len(regexp_extract_all(t, '{SYMBOLS}')) AS BIGINT) AS n_symbols,
    CAST(len(lines) - len(list_distinct(lines)) AS BIGINT) AS n_dup_lines, CAST(coalesce(r.n, 0) AS BIGINT) AS n_repeat_words FROM d LEFT JOIN r USING (doc_id)
)
SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed FROM c
"""
