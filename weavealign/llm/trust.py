"""URL filter: rules, and for the rest trust and distrust propagated over the host link graph. Native Spark only.

Hosts where allow rules hold on more than half of all pages are trusted seeds, hosts where block rules hold on more
than half are blocked seeds.
Trust is personalised PageRank from the trusted seeds along links; distrust is the same from the blocked seeds
against the links (who links to bad hosts is suspect). Masses are whole numbers, so that any order of addition
gives the same verdicts; all rounds work on the distinct host edges, never on pages. After ROUNDS rounds less than two
thousandths of the mass are still on their way. A host is blocked where its
distrust is above `margin` times its trust and above the noise floor; hosts that neither reaches are allowed.

Edges: absolute links (scheme or //) to another host; relative links stay on their host and carry nothing over.

Defined cases: null url or no `://`: empty host and path, no rule, allowed; null html: no links; pages repeated:
each is judged, edges are counted once; no seeds or no edges: rules and seeds alone decide; empty table: empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from weavealign.llm.common import Workspace, lower_ascii, table

#: (host, path, verdict)
RULES = [("com", "/", "allow"), ("example.com", "/en/", "block"), ("www.example.com", "/en/", "allow"), ("net", "/es/", "block"), ("net", "/fr/", "block")]
MASS, DAMPING, ROUNDS, MARGIN, FLOOR = 10**15, 85, 40, 1, 1000
LINK = r"""(?i)\b(?:href|src)\s*=\s*["']?((?:[a-z][a-z0-9+.-]*:)?//[^"'\s>]+)"""


def host_of(url: Column) -> Column:
    return F.coalesce(lower_ascii(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1)), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def rule_of(host: Column, path: Column, rules: list[tuple[str, str, str]]) -> tuple[Column, Column]:
    """(rule, verdict) of the longest rule that fits, null where none does."""
    rule = verdict = F.lit(None).cast("string")
    for h, p, v in sorted(rules, key=lambda r: len(r[0] + r[1])):
        fits = ((host == h) | host.endswith(f".{h}")) & path.startswith(p)
        rule, verdict = F.when(fits, h + p).otherwise(rule), F.when(fits, v).otherwise(verdict)
    return rule, verdict


def host_edges(pages: DataFrame) -> DataFrame:
    """Distinct (src, dst) host links of pages (host, html)."""
    links = pages.select(F.col("host").alias("src"), F.explode(F.array_distinct(F.transform(F.regexp_extract_all("html", F.lit(LINK), F.lit(1)), lambda u: F.lower(F.regexp_extract(u, r"//([^/?#]*)", 1))))).alias("dst"))
    return links.where("src <> '' AND dst <> '' AND src <> dst").distinct()


def propagate(ws: Workspace, seeds: DataFrame, edges: DataFrame, rounds: int = ROUNDS, damping: int = DAMPING) -> DataFrame:
    """(host, trust, distrust) from seeds (host, good): both masses in one pass over edges of both directions."""
    n = seeds.agg(F.count_if("good").alias("g"), F.count_if(~F.col("good")).alias("b")).first()
    start = seeds.select("host", F.when(F.col("good"), MASS // max(1, n["g"])).otherwise(0).alias("trust"), F.when(F.col("good"), 0).otherwise(MASS // max(1, n["b"])).alias("distrust"))
    start = ws.keep(start.select("host", F.col("trust").cast("long"), F.col("distrust").cast("long")), "seeds")
    ways = edges.select("src", "dst", F.lit(True).alias("along")).union(edges.select(F.col("dst"), F.col("src"), F.lit(False)))
    out = ways.groupBy("src", "along").agg(F.count(F.lit(1)).alias("degree"))
    ways = ws.keep(ways.join(out, ["src", "along"]), "ways")
    state = start
    if not ways.limit(1).count() or not n["g"] + n["b"]:
        return state
    back = start.select("host", F.expr(f"trust * {100 - damping} div 100").alias("trust"), F.expr(f"distrust * {100 - damping} div 100").alias("distrust"))
    for k in range(rounds):
        sent = state.join(ways, state["host"] == ways["src"]).select(
            F.col("dst").alias("host"),
            F.when(F.col("along"), F.expr(f"(trust div degree) * {damping} div 100")).otherwise(F.lit(0)).cast("long").alias("trust"),
            F.when(F.col("along"), F.lit(0)).otherwise(F.expr(f"(distrust div degree) * {damping} div 100")).cast("long").alias("distrust"),
        )
        state = sent.union(back).groupBy("host").agg(F.sum("trust").alias("trust"), F.sum("distrust").alias("distrust"))
        if k % 4 == 3 or k == rounds - 1:
            state = ws.keep(state, f"state{k}")
    return state


def judge_urls(pages: DataFrame, rules: list[tuple[str, str, str]] = RULES, margin: int = MARGIN) -> DataFrame:
    """(page_id, host, path, rule, verdict, trust, distrust) for every row of pages (page_id, url, html)."""
    ws = Workspace(pages.sparkSession, "trust")
    seen = pages.select("page_id", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"), "html")
    rule, verdict = rule_of(F.col("host"), F.col("path"), rules)
    judged = seen.select("page_id", "host", "path", rule.alias("rule"), verdict.alias("by_rule"))
    edges = ws.keep(host_edges(seen.select("host", "html")), "edges")
    votes = judged.where("host <> ''").groupBy("host").agg(F.count_if(F.col("by_rule") == "allow").alias("a"), F.count_if(F.col("by_rule") == "block").alias("b"), F.count(F.lit(1)).alias("n"))
    seeds = ws.keep(votes.where("2 * a > n OR 2 * b > n").select("host", (F.col("a") > F.col("b")).alias("good")), "hosts")
    hosts = propagate(ws, seeds, edges).select("host", "trust", "distrust")
    bad = hosts.where((F.col("distrust") > FLOOR) & (F.col("distrust") > margin * F.col("trust"))).select("host", F.lit(True).alias("bad"))
    out = judged.join(bad, "host", "left")
    return out.select("page_id", "host", "path", "rule", F.coalesce("by_rule", F.when(F.col("bad"), "block").otherwise("allow")).alias("verdict"))


def op1(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge_urls(table(spark, sf_dir, "pages").select("page_id", "url", "html"))


def _sql() -> str:
    lower = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    host = lower.format("coalesce(regexp_extract(url, '(?s)^.*?://([^/?#]*)', 1), '')")
    fits = [f"(host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}')" for h, p, _ in RULES]
    order = sorted(range(len(RULES)), key=lambda i: -len(RULES[i][0] + RULES[i][1]))
    rule = "CASE " + " ".join(f"WHEN {fits[i]} THEN '{RULES[i][0]}{RULES[i][1]}'" for i in order) + " END"
    verdict = "CASE " + " ".join(f"WHEN {fits[i]} THEN '{RULES[i][2]}'" for i in order) + " END"
    rounds = ""
    for k in range(ROUNDS):
        rounds += f""", s{k + 1} AS (SELECT host, CAST(sum(t) AS BIGINT) AS t, CAST(sum(d) AS BIGINT) AS d FROM (
            SELECT w.dst AS host, CASE WHEN along THEN (t // degree) * {DAMPING} // 100 ELSE 0 END AS t,
                   CASE WHEN along THEN 0 ELSE (d // degree) * {DAMPING} // 100 END AS d FROM s{k} JOIN ways w ON s{k}.host = w.src
            UNION ALL SELECT host, t * {100 - DAMPING} // 100, d * {100 - DAMPING} // 100 FROM s0) GROUP BY host)"""
    link = LINK.replace("'", "''")
    return f"""
    WITH p AS (SELECT page_id, {host} AS host, coalesce(regexp_extract(url, '(?s)^.*?://[^/?#]*([^?#]*)', 1), '') AS path, html FROM pages),
    j AS (SELECT page_id, host, path, html, {rule} AS rule, {verdict} AS by_rule FROM p),
    e AS (SELECT DISTINCT src, dst FROM (SELECT host AS src, lower(regexp_extract(unnest(regexp_extract_all(html, '{link}', 1)), '//([^/?#]*)', 1)) AS dst FROM j) WHERE src <> '' AND dst <> '' AND src <> dst),
    seeds AS (SELECT host, count(*) FILTER (by_rule = 'allow') > count(*) FILTER (by_rule = 'block') AS good FROM j WHERE host <> '' GROUP BY host
          HAVING 2 * count(*) FILTER (by_rule = 'allow') > count(*) OR 2 * count(*) FILTER (by_rule = 'block') > count(*)),
    n AS (SELECT greatest(1, count(*) FILTER (good)) AS g, greatest(1, count(*) FILTER (NOT good)) AS b FROM seeds),
    s0 AS (SELECT host, CASE WHEN good THEN {MASS} // g ELSE 0 END AS t, CASE WHEN good THEN 0 ELSE {MASS} // b END AS d FROM seeds, n),
    both_ways AS (SELECT src, dst, true AS along FROM e UNION ALL SELECT dst, src, false FROM e),
    ways AS (SELECT b.*, count(*) OVER (PARTITION BY src, along) AS degree FROM both_ways b){rounds},
    last AS (SELECT * FROM s{ROUNDS} WHERE EXISTS (SELECT 1 FROM e) UNION ALL SELECT * FROM s0 WHERE NOT EXISTS (SELECT 1 FROM e))
    SELECT page_id, j.host, path, rule, coalesce(by_rule, CASE WHEN d > {FLOOR} AND d > {MARGIN} * t THEN 'block' ELSE 'allow' END) AS verdict
    FROM j LEFT JOIN last ON last.host = j.host"""


SQL = _sql()
