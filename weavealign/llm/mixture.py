"""Mixing sources to target weights by a low-discrepancy schedule. Native Spark only.

Each source's documents, in an order shuffled by hash, form a stream of words that is cut into blocks of equal
length. The schedule's slots are points of a golden-ratio sequence (integer arithmetic modulo 2^32) mapped through
the cumulative shares; the r-th point that falls to a source takes the r-th block of its stream, which repeats once where
the target is above the source's size. So the points decide how much of a source the mix takes: its number of points
times its block, and never more than `repeats` times its size. Nothing is drawn, so reruns agree.

About `slots` points are laid, so the common block length follows the input. A source of which the target is below `fine`
such blocks has shorter blocks, `fine` of them (single words, if it has fewer), and a share of the points for as many, since
a sequence of few points can't meet a small share. A source of n points expected gets n within the sequence's discrepancy, a handful.

Running sums over a source go over two hash digits of its shuffled order first, so no source, however large, is
one window: a hot source's documents are spread over DIGITS^2 windows.

Defined cases: null or blank text: size 0, nothing taken; null source: a source of its own, last in order; repeated rows
count as documents of their own, each with its own share of the stream; null doc_ids are ordered by their texts; empty
table: empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from weavealign.llm.common import WORD, Workspace, table

WEIGHTS, PERCENT, REPEATS = (3, 1, 2), 150, 2
SLOTS, FINE, GOLDEN, CHUNK = 1 << 16, 1024, 2654435769, 256


def n_words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, percent: int = PERCENT, repeats: int = REPEATS) -> DataFrame:
    """(source, source_size, target) from (source, source_size), one row a source.

    Water filling: in the order of cap / weight, a source is capped while the level that the rest would share is above it.
    """
    order = Window.orderBy(F.col("source").isNull(), F.col("source"))
    w = sizes.withColumn("w", F.element_at(F.array(*map(F.lit, weights)), ((F.row_number().over(order) - 1) % len(weights) + 1).cast("int")).cast("long"))
    w = w.withColumn("cap", repeats * F.col("source_size"))
    fill = Window.orderBy((F.col("cap") / F.col("w")), F.col("source").isNull(), F.col("source"))
    every = Window.partitionBy()
    before = fill.rowsBetween(Window.unboundedPreceding, -1)
    total = percent * F.sum("source_size").over(every) / 100
    level = (total - F.coalesce(F.sum("cap").over(before), F.lit(0))) / (F.sum("w").over(every) - F.coalesce(F.sum("w").over(before), F.lit(0)))
    w = w.withColumn("level", level).withColumn("at", F.row_number().over(fill))
    w = w.withColumn("final", F.min(F.when(F.col("level") <= F.col("cap") / F.col("w"), F.struct("at", "level"))).over(every)["level"])
    target = F.when(F.col("cap") / F.col("w") <= F.coalesce("final", F.lit(float("inf"))), F.col("cap").cast("double")).otherwise(F.col("final") * F.col("w"))
    return w.select("source", "source_size", target.alias("target"))


def _running(df: DataFrame, keys: list[str]) -> DataFrame:
    """df with `offset`: the sum of size of all rows of the same keys before it, in the order (digit1, digit2, order)."""
    two = df.groupBy(*keys, "digit1", "digit2").agg(F.sum("size").alias("sum2"))
    one = two.groupBy(*keys, "digit1").agg(F.sum("sum2").alias("sum1"))
    before = lambda w: w.rowsBetween(Window.unboundedPreceding, -1)
    one = one.select(*keys, "digit1", F.coalesce(F.sum("sum1").over(before(Window.partitionBy(*keys).orderBy("digit1"))), F.lit(0)).alias("off1"))
    two = two.select(*keys, "digit1", "digit2", F.coalesce(F.sum("sum2").over(before(Window.partitionBy(*keys, "digit1").orderBy("digit2"))), F.lit(0)).alias("off2"))
    off = two.join(one, [*keys, "digit1"]).select(*keys, "digit1", "digit2", (F.col("off1") + F.col("off2")).alias("off"))
    inner = F.coalesce(F.sum("size").over(before(Window.partitionBy(*keys, "digit1", "digit2").orderBy("order", "tie"))), F.lit(0))
    return df.withColumn("inner", inner).join(off, [*keys, "digit1", "digit2"]).withColumn("offset", F.col("off") + F.col("inner"))


def blocks(goal: DataFrame, every: int, slots: int = SLOTS, fine: int = FINE) -> DataFrame:
    """goal (take) with `block`, the words of a source's blocks, and `points`, how many points it is expected to get."""
    block = F.greatest(F.lit(1), F.least(F.lit(max(1, every // slots)), F.expr(f"take div {fine}"))).cast("long")
    return goal.withColumn("block", block).withColumn("points", F.expr("(take + block div 2) div block"))


def schedule(plan: DataFrame, points: int, slots: int = SLOTS) -> DataFrame:
    """(slot, key, rank): to which source each point falls, and as its how-manieth, from plan (key, points); points: their sum."""
    p = plan.where("points > 0")
    if not points:
        return plan.sparkSession.createDataFrame([], "slot long, key string, rank long")
    cell = max(1, points // slots)
    upto = Window.orderBy("key").rowsBetween(Window.unboundedPreceding, 0)
    share = p.select("key", "points", F.sum("points").over(upto).alias("hi")).withColumn("lo", F.col("hi") - F.col("points"))
    cells = share.select("key", "lo", "hi", F.explode(F.sequence(F.expr(f"lo div {cell}"), F.expr(f"(hi - 1) div {cell}"))).alias("cell"))
    x = plan.sparkSession.range(points).select(F.col("id").alias("slot"), F.expr(f"shiftright((((id + 1) * {GOLDEN}) % 4294967296) * {points}, 32)").alias("y"))
    hit = x.withColumn("cell", F.expr(f"y div {cell}")).join(cells, "cell").where("lo <= y AND y < hi").select("slot", "key", F.expr(f"slot div {CHUNK}").alias("chunk"))
    counts = hit.groupBy("key", "chunk").agg(F.count(F.lit(1)).alias("n"))
    counts = counts.select("key", "chunk", F.coalesce(F.sum("n").over(Window.partitionBy("key").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    ranked = hit.withColumn("k", F.row_number().over(Window.partitionBy("key", "chunk").orderBy("slot")) - 1).join(counts, ["key", "chunk"])
    return ranked.select("slot", "key", (F.col("before") + F.col("k")).alias("rank"))


def mix(docs: DataFrame, slots: int = SLOTS, weights: tuple[int, ...] = WEIGHTS, percent: int = PERCENT, repeats: int = REPEATS) -> DataFrame:
    """One row for each row of docs and pass over its source of which the mix takes words.

    (doc_id, th, tie, size, source_size, target, pass, first_word, words, slot): words first_word .. first_word + words of the document,
    first taken in that slot; a document of which nothing is taken has one row with pass null and words 0.
    """
    ws = Workspace(docs.sparkSession, "mixture")
    h = F.md5(F.coalesce(F.col("doc_id").cast("string"), F.concat(F.lit("null"), F.xxhash64("text").cast("string"))).cast("binary"))
    key = F.coalesce(F.concat(F.lit("s"), F.col("source").cast("string")), F.lit("n"))
    rows = docs.select("doc_id", F.xxhash64("text").alias("th"), "source", key.alias("key"), n_words(F.col("text")).alias("size"), h.alias("order"))
    rows = rows.select("*", F.conv(F.substring("order", 1, 1), 16, 10).cast("int").alias("digit1"), F.conv(F.substring("order", 2, 2), 16, 10).cast("int").alias("digit2"), F.monotonically_increasing_id().alias("tie"))
    rows = ws.keep(rows, "rows")
    goal = targets(rows.groupBy("source").agg(F.sum("size").alias("source_size")), weights, percent, repeats)
    goal = goal.withColumn("key", F.coalesce(F.concat(F.lit("s"), F.col("source").cast("string")), F.lit("n"))).withColumn("take", F.round("target").cast("long")).drop("source")
    goal = ws.keep(goal, "goal")
    goal = ws.keep(blocks(goal, goal.agg(F.sum("take")).first()[0] or 0, slots), "blocks")
    slot = ws.keep(schedule(goal.select("key", "points"), goal.agg(F.sum("points")).first()[0] or 0, slots), "slots")
    # what the points that fell to a source take of its stream
    won = slot.groupBy("key").agg(F.count(F.lit(1)).alias("won"))
    goal = goal.join(won, "key", "left").select("key", "source_size", "target", "block", F.least(F.coalesce("won", F.lit(0)) * F.col("block"), repeats * F.col("source_size")).alias("end"))
    stream = ws.keep(_running(rows, ["key"]).join(goal, "key").select("doc_id", "th", "tie", "key", "size", "source_size", "target", "block", "end", "offset"), "stream")
    # a document's pieces in the blocks of each pass that the points reach
    each = stream.where("size > 0").select("*", F.explode(F.sequence(F.lit(0), F.lit(repeats - 1))).alias("pass"))
    each = each.withColumn("from", F.col("offset") + F.col("pass") * F.col("source_size")).withColumn("to", F.least(F.col("from") + F.col("size"), F.col("end"))).where("from < to")
    piece = each.select("*", F.explode(F.sequence(F.expr("from div block"), F.expr("(to - 1) div block"))).alias("rank"))
    piece = piece.join(slot, ["key", "rank"])
    got = piece.groupBy("tie", "pass").agg(
        F.min(F.greatest("from", F.col("rank") * F.col("block")) - F.col("from")).alias("first_word"),
        F.sum(F.least("to", (F.col("rank") + 1) * F.col("block")) - F.greatest("from", F.col("rank") * F.col("block"))).alias("words"),
        F.min("slot").alias("slot"),
    )
    return stream.select("doc_id", "th", "tie", "size", "source_size", "target").join(got, "tie", "left").withColumn("words", F.coalesce("words", F.lit(0)).cast("long"))


def op2(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = mix(table(spark, sf_dir, "documents").select("doc_id", "source", "text"))
    return out.groupBy("tie", "doc_id").agg(F.first("size").alias("size"), F.first("source_size").alias("source_size"), F.first("target").alias("target"), F.sum("words").alias("taken"), F.min("slot").alias("slot")).drop("tie")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mix as documents: one row a pass, cut where the source's target ends inside the document."""
    out = mix(docs).where("words > 0").select(F.col("doc_id").alias("__id"), F.col("th").alias("__th"), F.col("tie").alias("__tie"), F.col("pass").alias("__pass"), F.col("size").alias("__size"), F.col("first_word").alias("__first"), F.col("words").alias("__words"))
    same = docs.withColumn("__th", F.xxhash64("text")).withColumn("__n", F.lit(1))
    # repeated rows: as many rows of the mix meet as many rows of docs, so one of each stands for all
    once = same.dropDuplicates(["doc_id", "__th"])
    met = once.join(out, once["doc_id"].eqNullSafe(out["__id"]) & (once["__th"] == out["__th"]))
    part = F.array_join(F.slice(F.regexp_extract_all("text", F.lit(f"({WORD})"), F.lit(1)), (F.col("__first") + 1).cast("int"), F.col("__words").cast("int")), " ")
    text = F.when(F.col("__words") == F.col("__size"), F.col("text")).otherwise(part)
    back = {c: F.col(c) for c in docs.columns} | {"text": text}
    if "n_chars" in back:
        back["n_chars"] = F.length(text).cast(docs.schema["n_chars"].dataType)
    return met.select(*[v.alias(c) for c, v in back.items()])


SQL = r"""
WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS size, md5(CAST(doc_id AS VARCHAR)) AS h FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
o AS (SELECT *, CASE (row_number() OVER (ORDER BY source IS NULL, source) - 1) % 3 WHEN 0 THEN 3 WHEN 1 THEN 1 ELSE 2 END AS w, 2 * source_size AS cap FROM s),
f AS (SELECT *, (1.5 * sum(source_size) OVER () - coalesce(sum(cap) OVER b, 0)) / CAST(sum(w) OVER () - coalesce(sum(w) OVER b, 0) AS DOUBLE) AS level,
             row_number() OVER (ORDER BY cap / w, source IS NULL, source) AS pos
      FROM o WINDOW b AS (ORDER BY cap / w, source IS NULL, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
g AS (SELECT *, arg_min(level, pos) FILTER (level <= cap / w) OVER () AS final FROM f),
t AS (SELECT source, source_size, CASE WHEN cap / w <= coalesce(final, 1e300) THEN CAST(cap AS DOUBLE) ELSE final * w END AS target FROM g),
k AS (SELECT *, CAST(round(target) AS BIGINT) AS take, CAST(greatest(1, sum(CAST(round(target) AS BIGINT)) OVER () // {slots}) AS BIGINT) AS common FROM t),
b AS (SELECT *, greatest(1, least(common, take // {fine})) AS block FROM k),
w AS (SELECT *, (take + block // 2) // block AS points, coalesce('s' || source, 'n') AS key FROM b),
c AS (SELECT *, CAST(sum(points) OVER (ORDER BY key ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT) AS hi FROM w WHERE points > 0),
e AS (SELECT CAST(coalesce(max(hi), 0) AS BIGINT) AS n FROM c),
x AS (SELECT i AS slot, (((i + 1) * {golden}) % 4294967296) * n // 4294967296 AS y FROM e, range((SELECT n FROM e)) r(i)),
p AS (SELECT key, slot, row_number() OVER (PARTITION BY key ORDER BY slot) - 1 AS rank FROM x ASOF JOIN (SELECT key, hi - points AS lo FROM c) l ON x.y >= l.lo),
z AS (SELECT w.*, least(coalesce(won, 0) * block, 2 * source_size) AS stop FROM w LEFT JOIN (SELECT key, count(*) AS won FROM p GROUP BY key) USING (key)),
r AS (SELECT doc_id, size, source_size, target, key, block, stop,
             CAST(coalesce(sum(size) OVER (PARTITION BY d.source ORDER BY h, doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS a
      FROM d JOIN z ON d.source IS NOT DISTINCT FROM z.source),
m AS (SELECT r.*, CASE WHEN size > 0 AND a < stop THEN a // block END AS rank1, CASE WHEN size > 0 AND a + source_size < stop THEN (a + source_size) // block END AS rank2,
             CASE WHEN size > 0 THEN greatest(0, least(a + size, stop) - a) + greatest(0, least(a + source_size + size, stop) - a - source_size) ELSE 0 END AS taken FROM r)
SELECT doc_id, size, source_size, target, CAST(taken AS BIGINT) AS taken, least(p1.slot, p2.slot) AS slot
FROM m LEFT JOIN p p1 ON p1.key = m.key AND p1.rank = rank1 LEFT JOIN p p2 ON p2.key = m.key AND p2.rank = rank2
""".replace("{slots}", str(SLOTS)).replace("{fine}", str(FINE)).replace("{golden}", str(GOLDEN))
