"""Linear sketches of fragments' boundaries: edges inside a fragment cancel, as they are added at both of their ends.

Every form is an aggregate over incidences (label, src, dst, w): parts on one machine combine before they move, and the
parts of a fragment meet at a proxy. An edge is named by its ends; hashes only test and sample.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Fixed value: a prime for the threshold hash.
PRIME = 2_147_483_647
LEVELS = 40
FORMS = ("odd64", "threshold", "sparse_l0", "dense")
#: Vertices up to which dense vectors are written with their zeros.
DENSE_NODES = 512


def edge_hash(seed: int) -> Column:
    return F.xxhash64("src", "dst", F.lit(seed))


def threshold_hash(multiplier: int, limit: int, name: Column | None = None) -> Column:
    """The odd hash with two random numbers: 1 if the edge's name times an odd multiplier falls below the limit. 0 or 1.

    An edge's name is a number below PRIME made of both ends, so products stay within 62 bits whatever the ids.
    """
    name = F.pmod(F.xxhash64("src", "dst"), F.lit(PRIME)) if name is None else name
    return (F.pmod(name * F.lit(multiplier % PRIME), F.lit(PRIME)) <= F.lit(limit)).cast("bigint")


def tests_of(form: str, seed: int, trials: int) -> Column:
    """A word for each edge whose bits are its results in independent tests; the exclusive-or over a fragment's incidences has their parities.

    odd64: 64 tests by one hash. threshold: `trials` tests (63 at most) of two random numbers each.
    """
    if form == "odd64":
        return edge_hash(seed)
    word, name = F.lit(0).cast("bigint"), F.pmod(F.xxhash64("src", "dst"), F.lit(PRIME))
    for t in range(min(63, trials)):
        x = (seed * 1_103_515_245 + t * 12_345_701 + 1_013) % PRIME
        word = word.bitwiseOR(F.shiftleft(threshold_hash((x * 48_271 % PRIME) | 1, x * 16_807 % PRIME, name), t))
    return word


def proxy_of(label: Column, turn: int, k: int) -> Column:
    """The machine that collects a fragment's parts this round."""
    return F.pmod(F.xxhash64(label, F.lit(turn)), F.lit(k)).cast("int")


def cut_parity(inc: DataFrame, form: str = "odd64", seed: int = 1, trials: int = 8) -> DataFrame:
    """(label, parity): bits of independent tests; a bit of 1 is certain evidence of an edge that leaves the fragment.

    odd64: 64 tests in one word. threshold: `trials` tests of two random numbers each.
    """
    return inc.groupBy("label").agg(F.bit_xor(tests_of(form, seed, trials)).alias("parity"))


#: Windows of a pass, and passes: edges have one of WINDOWS ** PASSES numbers.
WINDOWS, PASSES = 4_096, 2


def oddhash_any(inc: DataFrame, k: int, seed: int = 1, trials: int = 32, turn: int = 0) -> DataFrame:
    """(label, src, dst): an edge out of each fragment by the odd-hash test on ranges of edge numbers; inc has a home.

    A test sums, modulo 2, the threshold hashes of a fragment's incidences in a range: inner edges count twice, so an odd sum is
    certain evidence of an edge out, and each of the trials sees one with constant chance. Every machine adds up its own
    part of a fragment, and the parts meet at the fragment's proxy. Each pass tells which of WINDOWS parts of the range has an odd
    sum; in the last range the exclusive-or of the ends is the edge, if there is only one: whoever uses it checks that.
    """
    from kgraph.plans.storage import cut, drop

    number = F.pmod(F.xxhash64("src", "dst", F.lit(seed + 5)), F.lit(WINDOWS**PASSES))
    held = cut(inc.select("label", "home", "src", "dst", number.alias("e"), tests_of("threshold", seed, trials).alias("word")))
    state, width = None, WINDOWS**PASSES
    for step in range(PASSES):
        rows = held if state is None else held.join(state, "label").where(F.floor(F.col("e") / F.lit(width)) == F.col("at")).drop("at")
        width //= WINDOWS
        sums = [F.bit_xor(c).alias(c) for c in (("word", "src", "dst") if step == PASSES - 1 else ("word",))]
        part = rows.withColumn("slot", F.floor(F.col("e") / F.lit(width))).groupBy("label", "home", "slot").agg(*sums)
        whole = part.withColumn("proxy", proxy_of(F.col("label"), turn, k)).groupBy("proxy", "label", "slot").agg(*sums)
        odd = whole.where("word <> 0").groupBy("label").agg(F.min_by(F.struct("slot", *(s for s in ("src", "dst") if s in whole.columns)), "slot").alias("e"))
        state = cut(odd.select("label", F.col("e.slot").alias("at"), *(f"e.{c}" for c in ("src", "dst") if c in whole.columns)))
    drop(held)
    return state.select("label", "src", "dst")


def find_any(inc: DataFrame, seed: int = 1, repeats: int = 1) -> DataFrame:
    """(label, src, dst): an edge out of each fragment, found with constant chance for each of the repeats.

    Level l keeps edges of l zero bits or more; where one edge is left, the exclusive-or of the names is its name, and
    the exclusive-or of a second hash says so. One aggregate by fragment and number of zero bits covers all levels and
    repeats, on few more rows than fragments; levels then add up within a fragment.
    """
    from pyspark.sql import Window

    turn = (F.explode(F.array(*[F.lit(r) for r in range(repeats)])) if repeats > 1 else F.lit(0)).alias("r")
    salt = F.col("r") * 101 + seed
    rows = inc.select("label", "src", "dst", turn).select("label", "src", "dst", "r", _trailing_zeros(F.xxhash64("src", "dst", salt)).alias("z"), F.xxhash64("dst", "src", salt + 7).alias("c"))
    part = rows.groupBy("label", "r", "z").agg(*[F.bit_xor(x).alias(x) for x in ("src", "dst", "c")])
    above = Window.partitionBy("label", "r").orderBy(F.desc("z")).rowsBetween(Window.unboundedPreceding, 0)
    level = part.select("label", "r", "z", *[F.bit_xor(x).over(above).alias(x) for x in ("src", "dst", "c")])
    lone = level.where((F.col("c") != 0) & (F.xxhash64("dst", "src", salt + 7) == F.col("c")))
    return lone.groupBy("label").agg(F.min(F.struct("r", "z", "src", "dst")).alias("e")).select("label", "e.src", "e.dst")


def _trailing_zeros(h: Column) -> Column:
    """Zero bits at the end of a word, from its last 40 bits."""
    x = F.pmod(h, F.lit(1 << LEVELS))
    return F.when(x == 0, LEVELS).otherwise(F.bit_count(x.bitwiseAND(-x) - 1))


def sparse_l0(inc: DataFrame, seed: int = 1) -> DataFrame:
    """(label, src, dst): the same with signed sums: an edge counts +1 at its smaller end and -1 at the other.

    Sums are made by fragment and own level and then added up from the top, so no row holds the cells of all levels: a
    level that no edge ends at has the cells of the next one above.
    """
    from pyspark.sql import Window

    wide = "decimal(38,0)"
    sign = F.when(F.col("v") == F.col("src"), 1).otherwise(-1)
    level = F.least(_trailing_zeros(edge_hash(seed)).bitwiseAND(F.lit(-2)), F.lit(LEVELS - 2))  # every other one
    check = F.xxhash64("dst", "src", F.lit(seed + 7))
    rows = inc.select("label", level.alias("z"), sign.alias("s"), *[(c.cast(wide) * sign).cast(wide).alias(n) for n, c in (("a", F.col("src")), ("b", F.col("dst")), ("c", check))])
    part = rows.groupBy("label", "z").agg(*[F.sum(x).cast(wide).alias(x) for x in ("s", "a", "b", "c")])
    above = Window.partitionBy("label").orderBy(F.desc("z")).rowsBetween(Window.unboundedPreceding, 0)
    cells = part.select("label", "z", *[F.sum(x).over(above).cast(wide).alias(x) for x in ("s", "a", "b", "c")])
    fits = (F.abs("s") == 1) & (F.abs("a") < F.lit(1 << 62)) & (F.abs("b") < F.lit(1 << 62))
    name = lambda x: F.when(fits, (F.col(x) * F.col("s")).cast(wide))
    named = cells.select("label", "z", name("a").cast("bigint").alias("src"), name("b").cast("bigint").alias("dst"), name("c").alias("c"))
    lone = named.where(F.xxhash64("dst", "src", F.lit(seed + 7)).cast(wide) == F.col("c"))
    return lone.groupBy("label").agg(F.min(F.struct("z", "src", "dst")).alias("e")).select("label", "e.src", "e.dst")


def sketch_bits(form: str, n: int, trials: int = 32) -> int:
    """Bits that one fragment's sketch has: a cell for each pair of vertices, a cell of four numbers a level, or a bit a test and window."""
    word = max(1, (max(2, n) - 1).bit_length())
    return {"dense": n * (n - 1) // 2 * 2, "sparse_l0": LEVELS // 2 * 4 * 2 * word, "threshold": trials * WINDOWS * PASSES, "odd64": LEVELS * 4 * 2 * word}[form]


def dense(inc: DataFrame, vertices: DataFrame, seed: int = 1, zeros: bool = True) -> DataFrame:
    """(label, src, dst): the costly form, a vector over all pairs of vertices for each fragment.

    Every (fragment, pair) is a row, with the sum of its signs; a pair of sum other than 0 leaves the fragment. With zeros the
    whole vectors are written, which small graphs only allow. Without, the cells that no edge adds to are not: they are 0 and are
    never picked, so the edges found are the same, on graphs of any size.
    """
    if zeros and (n := vertices.count()) > DENSE_NODES:
        raise ValueError(f"whole dense vectors hold every pair; {n} vertices are more than {DENSE_NODES}")
    sign = F.when(F.col("v") == F.col("src"), 1).otherwise(-1)
    held = inc.select("label", "src", "dst", sign.alias("s"))
    if zeros:
        pairs = vertices.select(F.col("v").alias("src")).join(F.broadcast(vertices.select(F.col("v").alias("dst"))), F.col("src") < F.col("dst"))
        held = inc.select("label").distinct().join(F.broadcast(pairs)).withColumn("s", F.lit(0)).unionByName(held)
    vectors = held.groupBy("label", "src", "dst").agg(F.sum("s").alias("x"))
    return vectors.where("x <> 0").groupBy("label").agg(F.min(F.struct(F.xxhash64("src", "dst", F.lit(seed)).alias("h"), "src", "dst")).alias("e")).select("label", "e.src", "e.dst")


def search_moe(inc: DataFrame, arity: int = 16, seed: int = 1, repeats: int = 2, form: str = "odd64", trials: int = 32) -> DataFrame:
    """(label, w, src, dst): each fragment's lightest outgoing edge by narrowing windows with parity tests.

    First the weight, then one end, then the other. Each pass looks at `arity` windows of all fragments in one
    aggregate of 64 * repeats tests a window (form threshold: trials * repeats tests); the lowest window of odd parity holds the edge.
    """
    from kgraph.plans.storage import cut

    bounds = inc.groupBy("label").agg(*[f(c).alias(f"{n}_{c}") for c in ("w", "src", "dst") for n, f in (("lo", F.min), ("hi", F.max))])
    state = cut(bounds)
    for target in ("w", "src", "dst"):
        while True:
            width = F.greatest(F.ceil((F.col(f"hi_{target}") - F.col(f"lo_{target}") + 1) / F.lit(arity)), F.lit(1)).cast("bigint")
            s = state.withColumn("width", width)
            inside = F.lit(True)
            for c in ("w", "src", "dst"):
                inside = inside & F.col(c).between(F.col(f"lo_{c}"), F.col(f"hi_{c}"))
            hit = inc.join(s, "label").where(inside).withColumn("slot", F.floor((F.col(target) - F.col(f"lo_{target}")) / F.col("width")))
            odd = hit.groupBy("label", "slot").agg(*[F.bit_xor(tests_of(form, seed + 31 * r, trials)).alias(f"x{r}") for r in range(repeats)])
            found = F.lit(False)
            for r in range(repeats):
                found = found | (F.col(f"x{r}") != 0)
            low = odd.where(found).groupBy("label").agg(F.min("slot").alias("slot"))
            now = s.join(low, "label")
            first = F.col(f"lo_{target}") + F.col("slot") * F.col("width")
            now = now.withColumn("__lo", first.cast("bigint")).withColumn("__hi", F.least(F.col("__lo") + F.col("width") - 1, F.col(f"hi_{target}")))
            state = cut(now.drop(f"lo_{target}", f"hi_{target}", "width", "slot").withColumnRenamed("__lo", f"lo_{target}").withColumnRenamed("__hi", f"hi_{target}"))
            if state.where(F.col(f"lo_{target}") < F.col(f"hi_{target}")).limit(1).count() == 0:
                break
    return state.select("label", F.col("lo_w").alias("w"), F.col("lo_src").alias("src"), F.col("lo_dst").alias("dst"))
