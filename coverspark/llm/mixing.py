"""Mixing sources to target weights along a time-varying curriculum.

Every source's documents lie on a tape in the order of a hash of id and text.
The target of a source fixes how far its tape is read, over and over if the
target exceeds the source.  A schedule says how fast each source is consumed
over training time; the integral of the schedule, inverted at a document's
place on the tape, gives the document's training position, and the mix is the
range-sorted order of positions.

Offsets on a tape come from sums per slice of the hash, so no source, however
large, is summed up in one task.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import row_keys, written

# fixed values: what a word is when sizes are counted
WORD = r"[^\x20\x09-\x0D]+"
_SLICES = 12  # bits of the hash that name a slice of a tape


@dataclass(frozen=True)
class Recipe:
    """Weights repeat over the sources in code-point order, null last;
    ``schedules`` repeat likewise and hold the consumption rate at evenly
    spaced points of training time, linear in between."""

    weights: tuple[float, ...] = (5.0, 2.0, 1.0)
    max_repeats: int = 3
    schedules: tuple[tuple[float, ...], ...] = ((1.5, 0.5), (1.0, 1.0), (0.5, 1.5))
    seed: int = 11
    max_sources: int = 1_000_000
    fillers: int = 3


def fill(sizes: list[int], weights: list[float], max_repeats: int) -> list[float]:
    """Targets that share out the sum of ``sizes`` by weight, none above
    ``max_repeats`` times its size, the excess shared again by weight."""
    total, target = float(sum(sizes)), [0.0] * len(sizes)
    free = [k for k in range(len(sizes)) if sizes[k] > 0]
    left = total
    while free:
        unit = left / sum(weights[k] for k in free)
        full = [k for k in free if unit * weights[k] > max_repeats * sizes[k]]
        for k in full or free:
            target[k] = float(max_repeats * sizes[k]) if full else unit * weights[k]
        if not full:
            break
        left = total - sum(target)
        free = [k for k in free if k not in set(full)]
    return target


def measured(docs: DataFrame, id_col: str, text_col: str, source_col: str, seed: int) -> DataFrame:
    """(id, k1, k2, source, size, place): narrow rows; place orders the tape."""
    k1, k2 = row_keys(id_col, text_col)
    size = F.coalesce(F.regexp_count(text_col, F.lit(WORD)), F.lit(0)).cast("long")
    return docs.select(
        F.col(id_col).alias("id"), k1.alias("k1"), k2.alias("k2"), F.col(source_col).cast("string").alias("source"), size.alias("size"), F.xxhash64(F.lit(seed), F.col(id_col), k1).alias("place")
    )


def source_table(rows: DataFrame, recipe: Recipe) -> DataFrame:
    """(source, sid, source_size, target, cum, rate): one row a source.

    The list of sources, a catalogue of at most ``max_sources`` names, is the
    one thing that the driver holds.
    """
    got = rows.groupBy("source").agg(F.sum("size").alias("n")).limit(recipe.max_sources + 1).collect()
    if len(got) > recipe.max_sources:
        raise ValueError(f"over {recipe.max_sources} sources")
    got.sort(key=lambda r: (r[0] is None, (r[0] or "").encode("utf-8", "surrogatepass")))
    sizes = [r[1] for r in got]
    cycle = recipe.weights
    targets = fill(sizes, [cycle[k % len(cycle)] for k in range(len(got))], recipe.max_repeats)
    out = []
    for k, (r, t) in enumerate(zip(got, targets)):
        rate = [float(x) for x in recipe.schedules[k % len(recipe.schedules)]]
        step = 1 / (len(rate) - 1)
        cum = [0.0]
        for a, b in zip(rate, rate[1:]):
            cum.append(cum[-1] + (a + b) / 2 * step)
        scale = t / cum[-1]
        out.append((r[0], k, r[1], t, [c * scale for c in cum], [x * scale for x in rate]))
    return rows.sparkSession.createDataFrame(out, "source string, sid int, source_size long, target double, cum array<double>, rate array<double>")


def _offsets(rows: DataFrame) -> DataFrame:
    """Adds the words on the tape before each row."""
    piece = rows.withColumn("slice", F.shiftrightunsigned("place", 64 - _SLICES).cast("int"))
    sums = piece.groupBy("sid", "slice").agg(F.sum("size").alias("words"))
    before = Window.partitionBy("sid").orderBy("slice").rowsBetween(Window.unboundedPreceding, -1)
    starts = sums.select("sid", "slice", F.coalesce(F.sum("words").over(before), F.lit(0)).alias("start"))
    inside = Window.partitionBy("sid", "slice").orderBy("place", "id", "k1", "k2").rowsBetween(Window.unboundedPreceding, -1)
    joined = piece.join(starts, ["sid", "slice"])
    return joined.withColumn("offset", F.col("start") + F.coalesce(F.sum("size").over(inside), F.lit(0))).drop("start", "slice")


def plan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", recipe: Recipe = Recipe()) -> DataFrame:
    """One row per row of ``docs``: id, k1, k2, source, size, source_size,
    target, copies, taken and positions (one a copy, from 0 to 1).

    A document is taken once for every pass in which it ends within the target.
    What is then missing is met by one more copy of up to ``fillers``
    documents a source, each the one whose size is closest to what is still
    missing: once so that any may go over the target and once so that only the
    last may, whichever comes closer in the end.  Empty documents are
    taken like others and count no words; an unsized source has target 0; a
    null source is a source; repeated rows are taken like different ones.
    An empty table gives an empty plan.
    """
    narrow = written(measured(docs, id_col, text_col, source_col, recipe.seed), "sizes")
    sources = source_table(narrow, recipe)
    rows = narrow.join(F.broadcast(sources.select(F.col("source").alias("s"), "sid", "source_size", "target")), F.col("source").eqNullSafe(F.col("s"))).drop("s")  # at most max_sources rows
    fits = F.floor((F.col("target") - F.col("offset") - F.col("size")) / F.greatest("source_size", F.lit(1))) + 1
    full = _offsets(rows).withColumn("full", F.least(F.greatest(fits, F.lit(0)), F.lit(recipe.max_repeats)).cast("int"))
    full = written(full, "tapes")
    gap = full.groupBy("sid").agg((F.first("target") - F.sum(F.col("full") * F.col("size"))).alias("gap"))
    gap = gap.withColumns({"x": F.array().cast("array<struct<k1:bigint,k2:bigint,offset:bigint>>")})
    spare = full.filter((F.col("full") < recipe.max_repeats) & (F.col("size") > 0)).select("sid", "size", F.struct("k1", "k2", "offset").alias("own"))

    def filled(over: list[bool], label: str) -> DataFrame:
        """The gap left and the copies added when each filler may go over the target or not."""
        rest = written(gap, label)  # a row a source
        for may in over:
            off = F.abs(F.col("size") - F.col("gap"))
            within = off < F.col("gap") if may else F.col("size") <= F.col("gap")
            fit = spare.join(F.broadcast(rest), "sid").filter(within & ~F.array_contains("x", F.col("own")))
            best = fit.groupBy("sid").agg(F.min(F.struct(off.alias("off"), F.col("own"), F.col("size"))).alias("b"))
            more = F.col("b").isNotNull()
            rest = rest.join(best, "sid", "left").select("sid", (F.col("gap") - F.coalesce("b.size", F.lit(0))).alias("gap"), F.when(more, F.concat("x", F.array("b.own"))).otherwise(F.col("x")).alias("x"))
            rest = written(rest, label)
        return rest

    ways = filled([True] * recipe.fillers, "closest").unionByName(filled([False] * (recipe.fillers - 1) + [True], "below"))
    extra = written(ways.groupBy("sid").agg(F.min_by("x", F.struct(F.abs("gap"), "x")).alias("x")), "fillers")
    curve = sources.select("sid", "cum", "rate")
    got = full.join(F.broadcast(extra), ["sid"], "left").join(F.broadcast(curve), "sid")
    chosen = F.coalesce(F.array_contains("x", F.struct("k1", "k2", "offset")), F.lit(False))
    n = F.col("full") + F.when(chosen, 1).otherwise(0)
    spread = F.shiftrightunsigned("place", 11) / F.lit(float(1 << 53)) * F.col("target")  # fillers stand anywhere in the demand
    middle = F.transform(
        F.sequence(F.lit(1), n),
        lambda e: F.least(F.when(e <= F.col("full"), F.col("offset") + (e - 1) * F.col("source_size") + F.col("size") / 2).otherwise(spread), F.col("target")),
    )
    spots = F.when(n > 0, F.transform(middle, lambda c: _when(F.greatest(c, F.lit(0.0))))).otherwise(F.array().cast("array<double>"))
    return got.select("id", "k1", "k2", "source", "size", "source_size", "target", n.alias("copies"), (n * F.col("size")).cast("long").alias("taken"), spots.alias("positions"))


def _when(words):
    """The training time at which a source's cumulative demand reaches ``words``."""
    last = F.size("cum") - 2
    k = F.least(F.greatest(F.size(F.filter("cum", lambda c: c <= words)) - 1, F.lit(0)), last)
    step = 1.0 / (F.size("cum") - 1)
    a, b = F.get("rate", k), F.get("rate", k + 1)
    need = words - F.get("cum", k)
    root = F.sqrt(F.greatest(a * a + 2.0 * (b - a) / step * need, F.lit(0.0)))
    # the root of a*x + (b-a)/(2*step)*x^2 = need, in the form that stays exact for a flat schedule
    x = F.when(a + root > 0, 2.0 * need / (a + root)).otherwise(0.0)
    return k * step + F.least(F.greatest(x, F.lit(0.0)), step)


def mixed(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", recipe: Recipe = Recipe()) -> DataFrame:
    """``docs`` as the mix has them: as many copies as planned, none for those
    not taken, range-sorted by training position.  Columns as in ``docs``.

    Texts and sources may be null.  Rows that are repeated share their copies
    between them, ties of position are broken by a hash, and an empty table stays empty.
    """
    old = docs.columns
    k1, k2 = row_keys(id_col, text_col)
    spots = plan(docs, id_col, text_col, source_col, recipe).filter("copies > 0").select("k1", "k2", F.explode("positions").alias("at"))
    spots = spots.groupBy("k1", "k2").agg(F.sort_array(F.collect_list("at")).alias("at"))
    own = docs.select(k1.alias("k1"), k2.alias("k2"), F.struct(*[F.col(f"`{c}`") for c in old]).alias("row"))
    rows = own.join(spots, ["k1", "k2"])
    # repeated rows share one key: each of them carries its part of the copies
    turn = F.row_number().over(Window.partitionBy("k1", "k2").orderBy("k1"))
    many = F.count("*").over(Window.partitionBy("k1", "k2"))
    rows = rows.withColumns({"turn": turn, "many": many})
    share = F.filter("at", lambda x, i: i % F.col("many") == F.col("turn") - 1)
    out = rows.select("row", "k1", F.posexplode(share).alias("i", "at"))
    return out.repartitionByRange("at", "k1", "i").sortWithinPartitions("at", "k1", "i").select(*[F.col("row").getField(c).alias(c) for c in old])
