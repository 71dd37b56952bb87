r"""Mixing sources to target weights by a time-varying curriculum.

A source's weight is a linear schedule over training time t in [0, 1]; its integral is the source's word target.
Documents of a source queue in a seeded hash order. The words queued before a document, as a share of the target,
invert the integrated schedule to the document's training position; a second pass over the source continues the
queue. Documents are range-sorted by position.

Targets: sources in code-point order, null last, weigh 3, 1, 2, repeating, and share 150 % of all words; a target stops
at 2 times its source's words, and the excess is shared again by weight until none is above (the water level of that
process is a ratio of whole numbers, so reruns agree to the last bit). Whole passes are taken first, then documents in
queue order while at least half of the next one fits: the words taken differ from a target by at most half a document.

Defined results. A null text has 0 words; a document without words is taken once in a first pass and has a position.
Null sources form one source, placed last. Repeated rows are documents of their own. A table without words has
targets 0. An empty table gives no rows. Other columns are ignored. No document is taken more than twice.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from partflow.llm.common import BLANKS, Workspace, ranked, table, text_or_empty

WEIGHTS = (3, 1, 2)
SHARE_PERCENT = 150
MOST_PASSES = 2
#: Rows in one slice of a queue; a slice is sorted in one task.
SLICE_ROWS = 4_000
SEED = 42


def word_count(text: Column) -> Column:
    """Runs of non-blanks: blanks become one character, then starts of words are the letters after a blank."""
    plain = F.translate(text, BLANKS[1:], BLANKS[0] * (len(BLANKS) - 1))
    return F.size(F.filter(F.split(plain, BLANKS[0]), lambda w: w != "")).cast("long")


def source_targets(ws: Workspace, sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, share_percent: int = SHARE_PERCENT, most: int = MOST_PASSES) -> DataFrame:
    """source, source_size, weight, place and target of each source. ``sizes``: source, size of each document."""
    sums = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    placed = ranked(ws, sums, [F.col("source").isNull(), F.col("source")], "place", "sources")
    weight = F.get(F.array(*map(F.lit, weights)), (F.col("place") % len(weights)).cast("int"))
    known = ws.keep(placed.withColumn("weight", weight.cast("long")).withColumn("cap", most * F.col("source_size")), "weighed")
    # A source is at its cap once the level reaches cap / weight. Each turn fixes those below the level of the rest.
    total = known.agg(F.sum("source_size")).first()[0] or 0
    reached, num, den = F.lit(False), 0, 1
    while total:
        done, rest, capped = known.agg(F.sum(F.when(reached, F.col("cap")).otherwise(0)), F.sum(F.when(reached, 0).otherwise(F.col("weight"))), F.count_if(reached)).first()
        if not rest:
            break
        num, den = share_percent * total - 100 * done, 100 * rest
        reached = F.col("weight").cast("decimal(38,0)") * F.lit(num).cast("decimal(38,0)") >= F.col("cap").cast("decimal(38,0)") * F.lit(den).cast("decimal(38,0)")
        if known.where(reached).count() == capped:
            break
    exact = (F.col("weight") * F.lit(num)).cast("double") / F.lit(den).cast("double")
    return known.withColumn("target", F.when(reached, F.col("cap").cast("double")).otherwise(exact)).drop("cap")


def inverse_schedule(share: Column, slope: Column) -> Column:
    """The time at which a schedule 1 + slope (2 t - 1) has spent ``share`` of its integral; -1 < slope < 1."""
    steady = 1 - slope
    return F.when(F.abs(slope) < 1e-9, share).otherwise((F.sqrt(steady * steady + 4 * slope * share) - steady) / (2 * slope))


def plan(docs: DataFrame, seed: int = SEED, mark: Column | None = None, **targets) -> DataFrame:
    """doc_id, source, size, source_size, target, passes, taken, position, position2 of every row of ``docs``.

    ``mark``, if given, is a column of ``docs`` to carry along, which tells rows of one doc_id apart.
    """
    ws = Workspace(docs.sparkSession, "mixture")
    # The text has a say, so that the rows of a null or repeated doc_id do not queue in one place.
    order = F.xxhash64(F.lit(seed), "doc_id", F.xxhash64("text"))
    marks = [] if mark is None else ["mark"]
    rows = ws.keep(docs.select("doc_id", "source", *([] if mark is None else [mark.alias("mark")]), word_count(text_or_empty()).alias("size"), order.alias("order")).withColumn("tie", F.monotonically_increasing_id()), "sizes")
    goals = source_targets(ws, rows, **targets)
    slices = max(1, -(-rows.count() // SLICE_ROWS))
    rows = rows.withColumn("slice", F.floor((F.col("order").cast("double") / 2.0**64 + 0.5) * slices).cast("long"))
    key = [F.col("source"), F.col("slice")]
    sums = rows.groupBy(*key).agg(F.sum("size").alias("words"))
    ahead = Window.partitionBy("source").orderBy("slice").rowsBetween(Window.unboundedPreceding, -1)
    starts = sums.withColumn("start", F.coalesce(F.sum("words").over(ahead), F.lit(0))).drop("words")
    inside = Window.partitionBy(*key).orderBy("order", "doc_id", "size", *marks, "tie").rowsBetween(Window.unboundedPreceding, -1)
    queued = rows.withColumn("inside", F.coalesce(F.sum("size").over(inside), F.lit(0))).withColumn("null", F.col("source").isNull()).withColumn("name", F.coalesce("source", F.lit("")))
    starts = starts.select(F.coalesce("source", F.lit("")).alias("name"), F.col("source").isNull().alias("null"), "slice", "start")
    goals = goals.select(F.coalesce("source", F.lit("")).alias("name"), F.col("source").isNull().alias("null"), "source_size", "target", "place")
    full = queued.join(starts, ["name", "null", "slice"]).join(goals, ["name", "null"])
    before = F.col("start") + F.col("inside")
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(1).cast("long")
    rest = F.col("target") - whole * F.col("source_size")
    fits = (before + F.col("size") / 2.0 <= rest) & (F.col("size") > 0)
    passes = whole + F.when(fits, 1).otherwise(0)
    # Slopes rise from early to late sources, so that the mix changes while the totals stay.
    slope = F.get(F.array(F.lit(-0.5), F.lit(0.0), F.lit(0.5)), (F.col("place") % 3).cast("int"))
    share = lambda turn: F.least(F.lit(1.0), F.when(F.col("target") > 0, (before + turn * F.col("source_size")) / F.col("target")).otherwise(0.0))
    at = lambda turn: F.when(passes > turn, inverse_schedule(share(turn), slope))
    return full.select("doc_id", *marks, "source", "size", "source_size", "target", passes.alias("passes"), (passes * F.col("size")).alias("taken"), at(0).alias("position"), at(1).alias("position2"), "tie")


def positions(planned: DataFrame, sort: bool = True) -> DataFrame:
    """The training order: a row for each time that a document is taken, range-sorted by position unless the caller will."""
    times = F.explode(F.filter(F.array("position", "position2"), lambda p: p.isNotNull())).alias("position")
    rows = planned.select("doc_id", *[c for c in ("mark",) if c in planned.columns], "source", "size", times)
    return rows.orderBy("position", "doc_id") if sort else rows


def op10_curriculum(spark: SparkSession, sf_dir: str) -> DataFrame:
    planned = plan(table(spark, sf_dir, "documents"))
    return planned.repartitionByRange("position", "doc_id").sortWithinPartitions("position", "doc_id").select("doc_id", "size", "source_size", "target", "taken", "position", "position2")
