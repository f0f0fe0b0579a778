"""Mixing sources to target weights by entropy balancing, in DataFrame functions only.

Every source gets a target of words.  Document rates are the closest ones to 1, in relative
entropy over words, that meet all targets, stay below the cap and keep the mix as long-winded
as the input: the mean log length of a word's document is to stay what it is in the sources
below their caps, as nearly as a ridge allows, so that it can always be solved.  The convex
dual has one multiplier per source and one for the length, which ties all documents of all
sources together; a document's rate is exponentially tilted by both, or the cap.  Newton's
method solves the dual: every step sums gradient and curvature over all rows by source, and as
the curvature is an arrow its one full row is eliminated by a sum over sources.  The driver
sees a few numbers per step, no source and no row.

Rates, to a millionth, become copies: every document gets the whole part of its rate; fractions
decide who gets one more copy, in the order of a seeded draw divided by the fraction, until the
source's remaining words are used up; the one document on that line is taken in part, so every
target is met to a word.  The running sums are taken within small ranges of that order and
shifted by the sums of the ranges before, so a source with a third of all rows is never in one
task; sources are ranked side by side in ranges too.

Defined results: a null text has size 0 and is never taken; a null source is a source of its
own, ranked last; null ids and repeated rows count as rows of their own; with no words at all
targets are 0; an empty table gives no rows; other columns are ignored by `mix` and kept by
`copies`.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, SharedTables, broadcast_if_small, without

#: Fixed values of the weighting: by rank of the source, repeating; share of all words; cap.
WEIGHTS = (5.0, 2.0, 1.0)
TOTAL_SHARE = 1.5
MOST_COPIES = 2
#: Newton steps, at most, and the share of all words that ends them.
NEWTON_STEPS, CLOSE = 10, 1e-12
#: Weight of the ridge on the length's multiplier, as a share of the targets.
RIDGE = 0.01
#: Rates are taken to this part of 1.
GRAIN = 1_000_000
#: Rows per range of the seeded order, about.
RANGE_ROWS = 20_000


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text.cast("string"), F.lit(WORD)), F.lit(0)).cast("long")


def seeded_unit(key: Column, seed: str) -> Column:
    """A reproducible number in [0, 1) with 52 bits, the same in any SQL engine with md5."""
    text = F.md5(F.concat(F.lit(seed), F.coalesce(key.cast("string"), F.lit("null"))))
    return F.conv(F.substring(text, 1, 13), 16, 10).cast("long") / F.lit(float(1 << 52))


def ranked(kept: SharedTables, df: DataFrame, name: str, *by: Column) -> DataFrame:
    """`df` with `name`, its rows numbered from 0 in the total order `by`: in ranges side by side,
    each shifted by the rows of the ranges before (one number per range goes to the driver)."""
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged = df.repartitionByRange(parts, *by).sortWithinPartitions(*by).withColumn("_id", F.monotonically_increasing_id())
    ranged = kept.put("ranked", ranged)
    range_of = F.shiftright("_id", 33)
    shifts, total = [F.lit(-1), F.lit(0).cast("long")], 0
    for part, rows in sorted(map(tuple, ranged.groupBy(range_of.alias("p")).count().collect())):
        shifts += [F.lit(part), F.lit(total).cast("long")]
        total += rows
    shift = F.create_map(*[x.cast("long") for x in shifts])
    return ranged.withColumn(name, F.col("_id").bitwiseAND((1 << 33) - 1) + shift[range_of]).drop("_id")


def targets(kept: SharedTables, totals: DataFrame, weights=WEIGHTS, share=TOTAL_SHARE, cap=MOST_COPIES) -> DataFrame:
    """(mix_source, source_size, rows) to those with `target`: weighted shares below the caps.

    The level L at which sum(min(cap * size, L * weight)) meets the total is found by stepping to
    where the sources that are open now would meet it, until none closes any more.
    """
    w = F.element_at(F.array(*map(F.lit, weights)), (F.pmod(F.col("_rank"), F.lit(len(weights))) + 1).cast("int"))
    order = [F.col("mix_source").isNull(), F.col("mix_source")]
    rows = ranked(kept, totals, "_rank", *order).withColumn("_w", w).withColumn("_cap", F.lit(float(cap)) * F.col("source_size"))
    rows = kept.put("weighted", rows.drop("_rank"))
    level = before = 0.0
    while True:
        shut = F.col("_cap") < F.lit(level) * F.col("_w")
        size, caught, weight = rows.agg(
            F.sum("source_size"), F.sum(F.when(shut, F.col("_cap")).otherwise(0.0)), F.sum(F.when(shut, 0.0).otherwise(F.col("_w")))
        ).first()
        if not weight:
            break
        before, level = level, (share * size - caught) / weight
        if level <= before:
            break
    return rows.select("mix_source", "source_size", "rows", F.least("_cap", F.lit(level) * F.col("_w")).alias("target"))


def _rate(cap: float) -> Column:
    return F.least(F.exp(F.col("_m") + F.col("_theta") * F.col("_x")), F.lit(float(cap)))


def tilted(kept: SharedTables, sized: DataFrame, goals: DataFrame, cap: float = MOST_COPIES, steps: int = NEWTON_STEPS) -> DataFrame:
    """`goals` with the solution of the dual: `_m` per source, `_theta` and the length's `_mean`.

    Sources at their cap and sources without words have no multiplier; `_m` is null there.
    """
    goals = goals.withColumn("_open", (F.col("target") < F.lit(float(cap)) * F.col("source_size")) & (F.col("target") > 0))
    rows = sized.join(broadcast_if_small(goals.where("_open").select(F.col("mix_source").alias("_s")), goals.count()), F.col("mix_source").eqNullSafe(F.col("_s"))).drop("_s")
    rows = kept.put("tilting", rows.where("size > 0").select("mix_source", F.col("size").cast("double").alias("_w"), F.log1p("size").alias("_l")))
    words, logs, _ = rows.agg(F.sum("_w"), F.sum(F.col("_w") * F.col("_l")), F.count("*")).first()
    mean, theta = (logs / words if words else 0.0), 0.0
    state = kept.put("dual-0", goals.withColumn("_m", F.when(F.col("_open"), F.log(F.col("target") / F.col("source_size")))))
    ridge = RIDGE * (state.where("_open").agg(F.sum("target")).first()[0] or 0.0)
    for step in range(1, steps + 1):
        if not words:
            break
        now = state.where("_open").select(F.col("mix_source").alias("_s"), "_m")
        tilt = rows.join(broadcast_if_small(now, state.count()), F.col("mix_source").eqNullSafe(F.col("_s"))).drop("_s")
        tilt = tilt.withColumn("_theta", F.lit(theta)).withColumn("_x", F.col("_l") - F.lit(mean)).withColumn("_t", F.col("_w") * _rate(cap))
        free = F.when(F.col("_t") < F.lit(float(cap)) * F.col("_w"), F.col("_t")).otherwise(0.0)
        sums = tilt.groupBy(F.col("mix_source").alias("_s")).agg(
            F.sum("_t").alias("_given"), F.sum(F.col("_t") * F.col("_x")).alias("_moment"),
            F.sum(free).alias("_a"), F.sum(free * F.col("_x")).alias("_b"), F.sum(free * F.col("_x") * F.col("_x")).alias("_c"),
        )
        joined = kept.put(f"sums-{step}", state.where("_open").join(sums, F.col("mix_source").eqNullSafe(F.col("_s"))).drop("_s"))
        off, least = F.col("target") - F.col("_given"), F.lit(1e-9) * F.col("source_size")
        steep = F.col("_a") > least
        over = F.when(steep, F.col("_b") / F.col("_a")).otherwise(0.0)
        far, moment, curve, pull, bend = joined.agg(
            F.sum(F.abs(off)), F.sum("_moment"), F.sum("_c"), F.sum(over * off), F.sum(over * F.col("_b"))
        ).first()
        gradient = -moment - ridge * theta
        if far + abs(gradient) <= CLOSE * words:
            break
        move = max(-1.0, min(1.0, (gradient - pull) / (curve + ridge - bend)))
        delta = F.when(steep, (off - F.col("_b") * F.lit(move)) / F.col("_a")).otherwise(F.lit(-0.5))
        moved = joined.select(F.col("mix_source").alias("_s"), F.greatest(F.lit(-1.0), F.least(F.lit(1.0), delta)).alias("_d"))
        same = F.col("mix_source").eqNullSafe(F.col("_s"))
        state = kept.put(f"dual-{step}", state.join(moved, same, "left").withColumn("_m", F.col("_m") + F.col("_d")).drop("_s", "_d"))
        theta += move
    return state.withColumn("_theta", F.lit(theta)).withColumn("_mean", F.lit(mean))


def _sized_columns(id_col: str, text_col: str, source_col: str) -> list[Column]:
    return [
        F.col(id_col).cast("long").alias("doc_id"),
        F.col(source_col).cast("string").alias("mix_source"),
        word_count(F.col(text_col)).alias("size"),
    ]


def _sized(docs: DataFrame, id_col: str, text_col: str, source_col: str) -> DataFrame:
    return docs.select(*_sized_columns(id_col, text_col, source_col))


def _goals(kept: SharedTables, sized: DataFrame, weights, share, cap) -> DataFrame:
    """Per source what the rates of its documents follow from."""
    totals = sized.groupBy("mix_source").agg(F.sum("size").alias("source_size"), F.count("*").alias("rows"))
    goals = tilted(kept, sized, kept.put("goals", targets(kept, totals, weights, share, cap)), cap)
    goals = goals.withColumn("_ranges", F.ceil(F.col("rows") / F.lit(RANGE_ROWS)) * 16).drop("rows").withColumnRenamed("mix_source", "_goal_source")
    return kept.put("rates", goals)


def _lined(rows: DataFrame, goals: DataFrame, seed: str, cap: float) -> DataFrame:
    """`rows` (doc_id, mix_source, size and others) with their rate, the copies it gives whole, and
    the place on the line where its fraction becomes one more (null: never)."""
    rows = rows.join(broadcast_if_small(goals, goals.count()), F.col("mix_source").eqNullSafe(F.col("_goal_source"))).drop("_goal_source")
    whole_rate = F.when(F.col("target") > 0, F.lit(float(cap))).otherwise(F.lit(0.0))
    rows = rows.withColumn("_x", F.log1p("size") - F.col("_mean")).withColumn("rate", F.when(F.col("_m").isNotNull(), _rate(cap)).otherwise(whole_rate))
    rows = rows.withColumn("_q", F.when(F.col("size") > 0, F.floor(F.col("rate") * F.lit(float(GRAIN)) + F.lit(0.5))).otherwise(0))
    rows = rows.withColumn("_whole", F.floor(F.col("_q") / F.lit(GRAIN))).withColumn("_part", F.pmod("_q", F.lit(GRAIN)))
    line = seeded_unit(F.col("doc_id"), seed) * F.lit(float(GRAIN)) / F.col("_part")  # uniform below rising odds
    return rows.withColumn("_line", F.when(F.col("_part") > 0, line))


def _taken(kept: SharedTables, sized: DataFrame, goals: DataFrame, seed: str, cap: float) -> DataFrame:
    rows, line, draw = _lined(sized, goals, seed, cap), F.col("_line"), seeded_unit(F.col("doc_id"), seed)
    # By the logarithm no range holds more than some 30 times its share, whatever the fractions.
    place = F.when(line.isNotNull(), F.log2(F.lit(1.0) + line) / F.lit(21.0)).otherwise(F.lit(1.0) + draw)
    rows = rows.select(
        "doc_id", "mix_source", "size", "source_size", "target", "rate", "_whole", "_line",
        F.floor(place * F.col("_ranges")).alias("_range"),
    )
    rows = kept.put("rated", rows)
    sums = rows.groupBy("mix_source", "_range").agg(
        F.sum(F.when(F.col("_line").isNotNull(), F.col("size")).otherwise(0)).alias("_sum"), F.sum(F.col("_whole") * F.col("size")).alias("_given")
    )
    earlier = Window.partitionBy("mix_source").orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    shifts = sums.select(
        F.col("mix_source").alias("_shift_source"),
        F.col("_range").alias("_shift_range"),
        F.coalesce(F.sum("_sum").over(earlier), F.lit(0)).alias("_shift"),
        F.sum("_given").over(Window.partitionBy("mix_source")).alias("_all_given"),
    )
    inside = Window.partitionBy("mix_source", "_range").orderBy(F.col("_line").asc_nulls_last(), "doc_id", "size")
    upto = F.sum("size").over(inside.rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("size")
    rows = rows.withColumn("_upto", upto)
    same = F.col("mix_source").eqNullSafe(F.col("_shift_source")) & (F.col("_range") == F.col("_shift_range"))
    rows = rows.join(shifts, same)
    extra = F.round("target").cast("long") - F.col("_all_given")
    part = F.least(F.col("size"), F.greatest(F.lit(0), extra - F.col("_upto") - F.col("_shift")))
    return rows.withColumn("taken", F.col("_whole") * F.col("size") + F.when(F.col("_line").isNotNull(), part).otherwise(F.lit(0)))


def mix(
    docs: DataFrame, seed: str = "mix:", weights=WEIGHTS, share=TOTAL_SHARE, cap=MOST_COPIES,
    id_col: str = "doc_id", text_col: str = "text", source_col: str = "source",
) -> DataFrame:
    """One row per document: its size, its source's size and target, its rate and words taken."""
    kept = SharedTables(docs.sparkSession, "mixing")
    sized = kept.put("sized", _sized(docs, id_col, text_col, source_col))
    goals = _goals(kept, sized, weights, share, cap)
    return _taken(kept, sized, goals, seed, cap).select("doc_id", "size", "source_size", "target", "taken", "rate")


def copies(docs: DataFrame, seed: str = "mix:", weights=WEIGHTS, share=TOTAL_SHARE, cap=MOST_COPIES) -> DataFrame:
    """`docs` with each row as often as the mix takes it, all columns untouched.

    A document taken in part is repeated if at least half of it is taken.  Rows that share an id,
    or have none, are told apart by size and source, and among equals of these by their number.
    """
    kept = SharedTables(docs.sparkSession, "mixing-copies")
    sized = kept.put("sized", _sized(docs, "doc_id", "text", "source"))
    goals = _goals(kept, sized, weights, share, cap)
    took = _taken(kept, sized, goals, seed, cap)
    times = F.when(F.col("size") > 0, F.floor(F.col("taken") / F.col("size") + F.lit(0.5))).otherwise(0).cast("int")
    columns = [F.col("doc_id").alias("_mix_id"), F.col("mix_source").alias("_mix_source"), F.col("size").alias("_mix_size"), "_whole", "_line"]
    took = kept.put("times", took.select(*columns, times.alias("_times")))
    shared = kept.put("shared-ids", took.groupBy("_mix_id").count().where("count > 1 or _mix_id is null").select(F.col("_mix_id").alias("_shared")))
    some = not shared.isEmpty()
    key = F.col("doc_id").cast("long")
    # Each source's fractions fill up in their order, so those that give a copy end at one document:
    # it alone travels, and the texts stay where they are.
    alone = took.join(shared, F.col("_mix_id") == F.col("_shared"), "left_anti").where("_mix_id is not null") if some else took
    ends = alone.where("_line is not null and _times > _whole").groupBy(F.col("_mix_source").alias("_end_source"))
    ends = ends.agg(F.max(F.struct(F.col("_line").alias("l"), F.col("_mix_id").alias("i"), F.col("_mix_size").alias("s"))).alias("_end"))
    ends = kept.put("ends", ends)
    once = docs.where(key.isNotNull()) if some else docs
    if some:
        ids = shared.where("_shared is not null")
        once = without(once, key, ids, ids.count())
    once = once.select(F.struct(*docs.columns).alias("_doc"), *_sized_columns("doc_id", "text", "source"))
    once = _lined(once, goals, seed, cap).join(broadcast_if_small(ends, ends.count()), F.col("mix_source").eqNullSafe(F.col("_end_source")), "left")
    here = F.struct(F.col("_line").alias("l"), F.col("doc_id").alias("i"), F.col("size").alias("s"))
    more = F.when(F.col("_line").isNotNull() & (here <= F.col("_end")), 1).otherwise(0)
    once = once.withColumn("_times", (F.col("_whole") + more).cast("int")).where("size > 0 and _times > 0")
    out = once.withColumn("_copy", F.explode(F.sequence(F.lit(1), "_times"))).select("_doc.*")
    if not some:
        return out
    held = docs.join(shared, key.eqNullSafe(F.col("_shared")), "left_semi")
    held = held.withColumn("_size", word_count(F.col("text"))).withColumn("_source", F.col("source").cast("string")).withColumn("_id", key)
    nth = Window.partitionBy("_id", "_source", "_size").orderBy(F.xxhash64("text"), F.xxhash64(*docs.columns))
    held = held.withColumn("_nth", F.row_number().over(nth))
    marks = took.join(shared, F.col("_mix_id").eqNullSafe(F.col("_shared")), "left_semi")
    rank = Window.partitionBy("_mix_id", "_mix_source", "_mix_size").orderBy(F.desc("_times"))
    marks = marks.withColumn("_mix_nth", F.row_number().over(rank)).where("_times > 0")
    same = (
        F.col("_id").eqNullSafe(F.col("_mix_id")) & F.col("_source").eqNullSafe(F.col("_mix_source"))
        & (F.col("_size") == F.col("_mix_size")) & (F.col("_nth") == F.col("_mix_nth"))
    )
    again = held.join(marks, same).withColumn("_copy", F.explode(F.sequence(F.lit(1), "_times")))
    return out.union(again.select(*docs.columns))


def oracle(steps: int = NEWTON_STEPS) -> str:
    """The same mix in SQL: the level by the sorted caps, `steps` unrolled Newton steps."""
    out = [r"""
WITH sized AS (
  SELECT doc_id, source,
         CASE WHEN text IS NULL THEN 0 ELSE len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')) END::BIGINT AS size
  FROM documents),
totals AS (SELECT source, sum(size)::BIGINT AS source_size FROM sized GROUP BY source),
ranked AS (
  SELECT *, row_number() OVER (ORDER BY (source IS NULL), source) AS r FROM totals),
weighted AS (
  SELECT *, [5.0, 2.0, 1.0][((r - 1) % 3 + 1)::INT]::DOUBLE AS w, 2.0::DOUBLE * source_size AS cap FROM ranked),
levels AS (
  SELECT *, row_number() OVER o AS line,
    (1.5::DOUBLE * sum(source_size) OVER () - coalesce(sum(cap) OVER (o ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
      / sum(w) OVER (o ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level
  FROM weighted WINDOW o AS (ORDER BY cap / w, r)),
level AS (SELECT coalesce(arg_min(level, line), 0) AS level FROM levels WHERE level * w <= cap),
goals AS (SELECT source, source_size, least(cap, level.level * w) AS target FROM levels, level),
open AS (SELECT *, ln(target / source_size) AS m0 FROM goals WHERE target < 2.0::DOUBLE * source_size AND target > 0),
docs AS (SELECT s.source, s.size::DOUBLE AS w, ln(1 + s.size::DOUBLE) AS l FROM sized s JOIN open o ON s.source IS NOT DISTINCT FROM o.source WHERE s.size > 0),
mean AS (SELECT sum(w * l) / sum(w) AS mean FROM docs),
ridge AS (SELECT 0.01::DOUBLE * sum(target) AS ridge FROM open),
d0 AS (SELECT source, source_size, target, m0 AS m, 0.0::DOUBLE AS theta FROM open)"""]
    for k in range(steps):
        out.append(f"""
t{k} AS (SELECT d.source, w, l - mean AS x, w * least(2.0::DOUBLE, exp(d.m + d.theta * (l - mean))) AS t
  FROM docs JOIN d{k} d ON docs.source IS NOT DISTINCT FROM d.source, mean),
s{k} AS (SELECT d.*, g.* EXCLUDE (source) FROM d{k} d JOIN (
  SELECT source, sum(t) AS given, sum(t * x) AS moment, sum(CASE WHEN t < 2 * w THEN t ELSE 0 END) AS a,
         sum(CASE WHEN t < 2 * w THEN t * x ELSE 0 END) AS b, sum(CASE WHEN t < 2 * w THEN t * x * x ELSE 0 END) AS c FROM t{k} GROUP BY source) g
  ON d.source IS NOT DISTINCT FROM g.source),
n{k} AS (SELECT greatest(-1, least(1, (-sum(moment) - any_value(ridge) * any_value(theta) - sum(CASE WHEN a > 1e-9 * source_size THEN b / a * (target - given) ELSE 0 END))
    / (sum(c) + any_value(ridge) - sum(CASE WHEN a > 1e-9 * source_size THEN b / a * b ELSE 0 END)))) AS move FROM s{k}, ridge),
d{k + 1} AS (SELECT source, source_size, target, theta + move AS theta,
    m + greatest(-1, least(1, CASE WHEN a > 1e-9 * source_size THEN (target - given - b * move) / a ELSE -0.5 END)) AS m FROM s{k}, n{k})""")
    out.append(f"""
rated AS (
  SELECT s.doc_id, s.source, s.size, g.source_size, g.target,
         CASE WHEN s.size = 0 THEN 0 WHEN d.m IS NULL THEN (CASE WHEN g.target > 0 THEN 2000000 ELSE 0 END)
              ELSE floor(least(2.0::DOUBLE, exp(d.m + d.theta * (ln(1 + s.size::DOUBLE) - mean))) * 1000000.0::DOUBLE + 0.5::DOUBLE) END::BIGINT AS q
  FROM sized s JOIN goals g ON s.source IS NOT DISTINCT FROM g.source LEFT JOIN d{steps} d ON s.source IS NOT DISTINCT FROM d.source LEFT JOIN mean ON true),
lined AS (
  SELECT *, q // 1000000 AS whole, CASE WHEN q % 1000000 > 0 THEN ('0x' || substr(md5('mix:' || doc_id), 1, 13))::BIGINT / 4503599627370496.0::DOUBLE
       * 1000000.0::DOUBLE / (q % 1000000) END AS line FROM rated),
ordered AS (
  SELECT *, round(target)::BIGINT - sum(whole * size) OVER (PARTITION BY source) AS extra,
         sum(CASE WHEN line IS NULL THEN 0 ELSE size END) OVER (PARTITION BY source ORDER BY line NULLS LAST, doc_id, size ROWS UNBOUNDED PRECEDING) - size AS upto
  FROM lined)
SELECT doc_id, size, source_size, round(target, 6) AS target,
       (whole * size + CASE WHEN line IS NULL THEN 0 ELSE least(size, greatest(0, extra - upto)) END)::BIGINT AS taken
FROM ordered
""")
    return ",".join(out[:-1]) + "," + out[-1]


ORACLE = oracle()
