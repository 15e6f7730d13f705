"""Operators a user of the methods needs around them: windows, as-of and range joins, grouping sets, UDF forms."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from weavealign import workloads as w
from weavealign.functions.text import edit_distance
from weavealign.oracles import catalogue as oc
from weavealign.sources import testbeds as tb


def imbalance(s: SparkSession, d: str) -> DataFrame:
    """Share of matches among all pairs and among candidates."""
    p = w.profiles(s, d)
    n = p.agg(F.count_if(F.col("onto") == 0).alias("a"), F.count_if(F.col("onto") == 1).alias("b"))
    g, c = tb.gold(p), w.candidates(p)
    kept = g.join(c, ["src_id", "tgt_id"], "left_semi").agg(F.count(F.lit(1)).alias("kept"))
    one = n.crossJoin(g.agg(F.count(F.lit(1)).alias("matches"))).crossJoin(c.agg(F.count(F.lit(1)).alias("candidates"))).crossJoin(kept)  # single rows
    return one.select("matches", F.round(F.col("matches") / (F.col("a") * F.col("b")), 6).alias("before"), F.round(F.col("kept") / F.col("candidates"), 6).alias("after"))


def tree_matcher(s: SparkSession, d: str, leaf: float = 0.6, least: float = 0.6) -> DataFrame:
    """Linguistic and structural: label similarity of leaves, blended with the share of similar leaves under both parents."""
    p = w.profiles(s, d)
    side = lambda o, x, key: p.where(F.col("onto") == o).select(F.col("elem_id").alias(key), F.lower("label").alias(f"{x}_label"), F.col("parent").alias(f"{x}_parent"))
    c = w.candidates(p).select("src_id", "tgt_id").join(side(0, "x", "src_id"), "src_id").join(side(1, "y", "tgt_id"), "tgt_id")
    c = c.withColumn("leaf", 1 - edit_distance(F.col("x_label"), F.col("y_label")))
    up = c.groupBy("x_parent", "y_parent").agg((F.count_if(F.round("leaf", 9) >= leaf) / F.count(F.lit(1))).alias("up"))
    return c.join(up, ["x_parent", "y_parent"]).withColumn("score", F.round(0.5 * F.col("leaf") + 0.5 * F.col("up"), 6)).where(F.col("score") >= least).select("src_id", "tgt_id", "score")


def latest_signup(s: SparkSession, d: str) -> DataFrame:
    """As-of join within one table: each event with its user's latest signup value so far."""
    so_far = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return tb.table(s, d, "events").select("event_id", F.last(F.when(F.col("event_type") == "signup", F.col("value")), ignorenulls=True).over(so_far).alias("signup_value"))


def daily_growth(s: SparkSession, d: str) -> DataFrame:
    """Daily counts of each type, their change and a moving sum over three days."""
    days = tb.table(s, d, "events").groupBy("event_type", F.date_format("ts", "yyyy-MM-dd").alias("day")).agg(F.count(F.lit(1)).alias("n"))
    by = Window.partitionBy("event_type").orderBy("day")
    return days.select("event_type", "day", "n", (F.col("n") - F.lag("n").over(by)).alias("change"), F.sum("n").over(by.rowsBetween(-2, 0)).alias("moving"))


def vote_grouping_sets(s: SparkSession, d: str) -> DataFrame:
    e = tb.table(s, d, "events").select("event_type", (F.col("user_id") % 4).alias("team"))
    return e.groupingSets([[F.col("event_type"), F.col("team")], [F.col("event_type")], []], "event_type", "team").agg(F.count(F.lit(1)).alias("n"))


def ranked_parts(s: SparkSession, d: str) -> DataFrame:
    by = Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"))
    return tb.table(s, d, "part").select("p_partkey", F.rank().over(by).alias("rank"), F.dense_rank().over(by).alias("dense"), F.round(F.percent_rank().over(by), 6).alias("percent"))


def near_names(s: SparkSession, d: str, most: int = 3) -> DataFrame:
    """Edit-distance join of distinct names; a name meets only names whose length differs by at most `most`, by an equi-join on length."""
    names = tb.table(s, d, "part").select(F.lower("p_name").alias("v")).distinct().withColumn("n", F.length("v"))
    a = names.select(F.col("v").alias("a"), F.explode(F.sequence(F.col("n") - most, F.col("n") + most)).alias("n"))
    return a.join(names.withColumnRenamed("v", "b"), "n").where((F.col("a") < F.col("b")) & (F.levenshtein("a", "b") <= most)).select("a", "b", F.levenshtein("a", "b").alias("edits"))


def arrow_vote(s: SparkSession, d: str) -> DataFrame:
    """A user's labelling function as an Arrow UDF, for what Column functions cannot say."""

    @F.pandas_udf("int")
    def vote(name: pd.Series, kind: pd.Series) -> pd.Series:
        return (name.str.len() > kind.str.len()).astype("int32")

    return tb.table(s, d, "part").select("p_partkey", vote("p_name", "p_type").alias("vote"))


_LABEL = oc.edit("lower(x.label)", "lower(y.label)")
_DAYS = "SELECT event_type, strftime(ts, '%Y-%m-%d') AS day, count(*) AS n FROM events GROUP BY ALL"
ENTRIES = {
    "q_imbalance": (imbalance, f"WITH {oc.CANDIDATES} SELECT (SELECT count(*) FROM gold) AS matches, round((SELECT count(*) FROM gold) / ((SELECT count(*) FROM cat WHERE onto = 0) * (SELECT count(*) FROM cat WHERE onto = 1))::DOUBLE, 6) AS before, round((SELECT count(*) FROM gold SEMI JOIN pairs USING (src_id, tgt_id)) / (SELECT count(*) FROM pairs)::DOUBLE, 6) AS after"),
    "sm_tree": (tree_matcher, f"""WITH {oc.CANDIDATES}, c AS (SELECT src_id, tgt_id, x.parent AS xp, y.parent AS yp, 1 - {_LABEL} AS leaf FROM pairs JOIN prof x ON x.onto = 0 AND x.elem_id = src_id JOIN prof y ON y.onto = 1 AND y.elem_id = tgt_id),
u AS (SELECT xp, yp, count(*) FILTER (round(leaf, 9) >= 0.6) / count(*)::DOUBLE AS up FROM c GROUP BY ALL), s AS (SELECT src_id, tgt_id, round(0.5::DOUBLE * leaf + 0.5::DOUBLE * up, 6) AS score FROM c JOIN u USING (xp, yp)) SELECT * FROM s WHERE score >= 0.6"""),
    "op_asof_signup": (latest_signup, "SELECT event_id, last_value(CASE WHEN event_type = 'signup' THEN value END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS signup_value FROM events"),
    "op_window_growth": (daily_growth, f"SELECT event_type, day, n, n - lag(n) OVER (PARTITION BY event_type ORDER BY day) AS change, CAST(sum(n) OVER (PARTITION BY event_type ORDER BY day ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS moving FROM ({_DAYS})"),
    "op_grouping_sets": (vote_grouping_sets, "SELECT event_type, user_id % 4 AS team, count(*) AS n FROM events GROUP BY GROUPING SETS ((event_type, user_id % 4), (event_type), ())"),
    "op_window_ranks": (ranked_parts, "SELECT p_partkey, CAST(rank() OVER b AS INT) AS rank, CAST(dense_rank() OVER b AS INT) AS dense, round(percent_rank() OVER b, 6) AS percent FROM part WINDOW b AS (PARTITION BY p_brand ORDER BY p_retailprice DESC)"),
    "op_range_edit_join": (near_names, "WITH n AS (SELECT DISTINCT lower(p_name) AS v FROM part) SELECT x.v AS a, y.v AS b, CAST(levenshtein(x.v, y.v) AS INT) AS edits FROM n x JOIN n y ON x.v < y.v AND levenshtein(x.v, y.v) <= 3"),
    "udf_arrow_vote": (arrow_vote, "SELECT p_partkey, CAST(length(p_name) > length(p_type) AS INT) AS vote FROM part"),
}
QUERIES = {k: v[0] for k, v in ENTRIES.items()}
SQL = {k: v[1] for k, v in ENTRIES.items()}
