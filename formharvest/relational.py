"""Relational operators around the methods, each on a table of a workload, with its DuckDB counterpart."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from formharvest import workloads as wl
from formharvest.oracles import default_sql, on_t, plan_sql, simulate_sql
from formharvest.operators import crawl
from formharvest.plans import samples
from formharvest.sources import table_source as src
from formharvest.tables import table

_DOCS8 = "SELECT source, lang, coalesce(CAST(quality AS VARCHAR), 'none') AS quality, n_chars FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id"


def _cells5(spark: SparkSession, sf_dir: str) -> DataFrame:
    return src.rows(spark, sf_dir, wl.W5).filter("c0 IS NOT NULL AND c1 IS NOT NULL")


def _docs8(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = table(spark, sf_dir, "labels").select("doc_id", "quality")
    return table(spark, sf_dir, "documents").select("doc_id", "source", "lang", "n_chars").join(labels, "doc_id", "left").select("source", "lang", F.coalesce(F.col("quality").cast("string"), F.lit("none")).alias("quality"), "n_chars")


def _w2(spark: SparkSession, sf_dir: str) -> DataFrame:
    return crawl.run(spark, sf_dir, wl.W2)


def _plan2(spark: SparkSession) -> DataFrame:
    return samples.plan_diagonal_random(spark, wl.W2.sizes)


_cells = f"(SELECT * FROM ({wl.W5.rows_sql()}) WHERE c0 IS NOT NULL AND c1 IS NOT NULL)"


def register_all(add: Callable) -> None:
    @add("rel_cube_margins_w5", f"SELECT c0, c1, CAST(grouping_id(c0, c1) AS BIGINT) AS gid, count(*) AS n FROM {_cells} GROUP BY CUBE (c0, c1)")
    def cube(spark: SparkSession, sf_dir: str) -> DataFrame:
        return _cells5(spark, sf_dir).cube("c0", "c1").agg(F.grouping_id().alias("gid"), F.count(F.lit(1)).alias("n"))

    @add("rel_rollup_w8", f"SELECT source, lang, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars FROM ({_DOCS8}) GROUP BY ROLLUP (source, lang)")
    def rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
        return _docs8(spark, sf_dir).rollup("source", "lang").agg(F.count(F.lit(1)).alias("n"), F.sum("n_chars").alias("chars"))

    @add("rel_grouping_sets_w8", f"SELECT lang, quality, count(*) AS n FROM ({_DOCS8}) GROUP BY GROUPING SETS ((lang), (quality), ())")
    def grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
        _docs8(spark, sf_dir).createOrReplaceTempView("docs8")
        return spark.sql("SELECT lang, quality, count(*) AS n FROM docs8 GROUP BY GROUPING SETS ((lang), (quality), ())")

    @add("rel_semi", f"WITH {simulate_sql(wl.W2)} SELECT query_idx FROM plan WHERE query_idx IN (SELECT query_idx FROM ans)")
    def semi(spark: SparkSession, sf_dir: str) -> DataFrame:
        plan = _plan2(spark)
        return plan.join(src.answer(src.rows(spark, sf_dir, wl.W2), plan, wl.W2), "query_idx", "left_semi").select("query_idx")

    @add("rel_anti", f"WITH {simulate_sql(wl.W2)} SELECT query_idx FROM plan WHERE query_idx NOT IN (SELECT query_idx FROM ans)")
    def anti(spark: SparkSession, sf_dir: str) -> DataFrame:
        plan = _plan2(spark)
        return plan.join(src.answer(src.rows(spark, sf_dir, wl.W2), plan, wl.W2), "query_idx", "left_anti").select("query_idx")

    @add("rel_range_join_stops", on_t(wl.W2, "SELECT CAST(b AS BIGINT) AS budget, max(query_idx) AS last_query FROM t JOIN (SELECT unnest([500, 1000, 2000, 4000]) AS b) ON o <= b GROUP BY 1"))
    def range_join(spark: SparkSession, sf_dir: str) -> DataFrame:
        budgets = spark.createDataFrame([(500,), (1000,), (2000,), (4000,)], "budget long")
        return _w2(spark, sf_dir).join(F.broadcast(budgets), F.col("o") <= F.col("budget")).groupBy("budget").agg(F.max("query_idx").alias("last_query"))

    @add("rel_asof_last_query", "SELECT event_id, max(CASE WHEN event_type = 'click' THEN event_id END) OVER (PARTITION BY user_id ORDER BY event_id) AS last_click FROM events")
    def asof(spark: SparkSession, sf_dir: str) -> DataFrame:
        own = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, 0)
        e = table(spark, sf_dir, "events").select("event_id", "user_id", "event_type")
        return e.select("event_id", F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(own).alias("last_click"))

    @add(
        "rel_interval_failures",
        "WITH e AS (SELECT event_id, user_id, event_type, CAST(floor(epoch(ts)) AS BIGINT) AS s FROM events) SELECT f.event_id AS failure, count(q.event_id) AS queries FROM e f LEFT JOIN e q ON q.user_id = f.user_id AND q.event_type = 'view' AND q.s BETWEEN f.s AND f.s + 3600 WHERE f.event_type = 'error' GROUP BY 1",
    )
    def interval(spark: SparkSession, sf_dir: str) -> DataFrame:
        """Queries within an hour after each failure: hour buckets make the interval an equality before the exact test."""
        second = F.unix_seconds(F.expr("make_timestamp(year(ts), month(ts), day(ts), hour(ts), minute(ts), second(ts), 'UTC')"))
        e = table(spark, sf_dir, "events").select("event_id", "user_id", "event_type", second.alias("s"))
        bucket = F.floor(F.col("s") / 3600)
        failed = e.filter("event_type = 'error'").select(F.col("event_id").alias("failure"), "user_id", F.col("s").alias("at"), F.explode(F.array(bucket, bucket + 1)).alias("b"))
        views = e.filter("event_type = 'view'").select("user_id", "s", bucket.alias("b"))
        hits = failed.join(views, ["user_id", "b"]).filter(F.col("s").between(F.col("at"), F.col("at") + 3600)).groupBy("failure").agg(F.count(F.lit(1)).alias("queries"))
        return e.filter("event_type = 'error'").select(F.col("event_id").alias("failure")).join(hits, "failure", "left").select("failure", F.coalesce("queries", F.lit(0)).alias("queries"))

    @add("rel_topk_choices", f"SELECT lang, source, n FROM (SELECT lang, source, count(*) AS n, row_number() OVER (PARTITION BY lang ORDER BY count(*) DESC, source) AS rn FROM ({_DOCS8}) GROUP BY 1, 2) WHERE rn <= 3")
    def topk(spark: SparkSession, sf_dir: str) -> DataFrame:
        n = _docs8(spark, sf_dir).groupBy("lang", "source").agg(F.count(F.lit(1)).alias("n"))
        return n.withColumn("rn", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "source"))).filter("rn <= 3").drop("rn")

    @add("rel_intersect_default", f"WITH {simulate_sql(wl.W4)} SELECT rec FROM ({default_sql(wl.W4)}) INTERSECT SELECT rec FROM ans WHERE query_idx <= 26")
    def intersect(spark: SparkSession, sf_dir: str) -> DataFrame:
        source = src.rows(spark, sf_dir, wl.W4)
        got = src.answer(source, samples.plan_diagonal_random(spark, wl.W4.sizes, 26), wl.W4)
        return src.default_answer(source, wl.W4).select("rec").intersect(got.select("rec"))

    @add("rel_except_new", f"WITH {simulate_sql(wl.W4)} SELECT rec FROM ans WHERE query_idx <= 26 EXCEPT SELECT rec FROM ({default_sql(wl.W4)})")
    def except_new(spark: SparkSession, sf_dir: str) -> DataFrame:
        source = src.rows(spark, sf_dir, wl.W4)
        got = src.answer(source, samples.plan_diagonal_random(spark, wl.W4.sizes, 26), wl.W4)
        return got.select("rec").subtract(src.default_answer(source, wl.W4).select("rec"))

    @add("rel_rank_choices", on_t(wl.W2, "SELECT query_idx, rank() OVER (ORDER BY u DESC) AS r, dense_rank() OVER (ORDER BY u DESC) AS dr, round(percent_rank() OVER (ORDER BY u DESC), 6) AS pr FROM t"))
    def rank(spark: SparkSession, sf_dir: str) -> DataFrame:
        own = Window.partitionBy("form_id").orderBy(F.desc("u"))
        return _w2(spark, sf_dir).select("query_idx", F.rank().over(own).cast("long").alias("r"), F.dense_rank().over(own).cast("long").alias("dr"), F.round(F.percent_rank().over(own), 6).alias("pr"))

    @add("rel_ntile_yield", on_t(wl.W2, "SELECT query_idx, ntile(4) OVER (ORDER BY u DESC, query_idx) AS quarter FROM t"))
    def ntile(spark: SparkSession, sf_dir: str) -> DataFrame:
        return _w2(spark, sf_dir).select("query_idx", F.ntile(4).over(Window.partitionBy("form_id").orderBy(F.desc("u"), "query_idx")).cast("long").alias("quarter"))

    @add("rel_lag_gain", on_t(wl.W2, "SELECT query_idx, u - lag(u) OVER (ORDER BY query_idx) AS gain, lead(u) OVER (ORDER BY query_idx) AS following FROM t"))
    def lag(spark: SparkSession, sf_dir: str) -> DataFrame:
        own = Window.partitionBy("form_id").orderBy("query_idx")
        return _w2(spark, sf_dir).select("query_idx", (F.col("u") - F.lag("u").over(own)).alias("gain"), F.lead("u").over(own).alias("following"))

    @add("rel_first_last_cycle", on_t(wl.W2, "SELECT cycle, arg_min(u, query_idx) AS first_u, arg_max(u, query_idx) AS last_u, max(u) AS most FROM t GROUP BY 1"))
    def first_last(spark: SparkSession, sf_dir: str) -> DataFrame:
        return _w2(spark, sf_dir).groupBy("cycle").agg(F.min_by("u", "query_idx").alias("first_u"), F.max_by("u", "query_idx").alias("last_u"), F.max("u").alias("most"))

    @add("rel_json_events", "SELECT CAST(json_extract_string(props, '$.k') AS INT) AS k, count(*) AS n FROM events GROUP BY 1")
    def json(spark: SparkSession, sf_dir: str) -> DataFrame:
        return table(spark, sf_dir, "events").select(F.from_json("props", "k int").alias("p")).groupBy(F.col("p.k").alias("k")).agg(F.count(F.lit(1)).alias("n"))

    @add("rel_approx_distinct_fp")
    def approx(spark: SparkSession, sf_dir: str) -> DataFrame:
        return crawl.records_of(src.answer(src.rows(spark, sf_dir, wl.W2B), samples.plan_diagonal_random(spark, wl.W2B.sizes), wl.W2B)).agg(F.approx_count_distinct("fp").alias("about"))

    @add("rel_median_time", f"SELECT quantile_disc(('0x' || substr(md5('2:' || query_idx || ':1'), 1, 8))::BIGINT % 23001 + 2000, 0.5) AS median_ms, min(('0x' || substr(md5('2:' || query_idx || ':1'), 1, 8))::BIGINT % 23001 + 2000) AS least_ms FROM ({plan_sql(wl.W2.sizes)})")
    def median(spark: SparkSession, sf_dir: str) -> DataFrame:
        t = _plan2(spark).select(src.latency_ms(2, F.col("query_idx"), F.lit(1)).alias("ms"))
        return t.agg(F.percentile_approx("ms", 0.5, 1_000_000).alias("median_ms"), F.min("ms").alias("least_ms"))

    @add("rel_crosstab_w5", f"SELECT c1 AS segment, count(*) FILTER (c0 = 0) AS n0, count(*) FILTER (c0 = 6) AS n6 FROM {_cells} GROUP BY 1")
    def crosstab(spark: SparkSession, sf_dir: str) -> DataFrame:
        return _cells5(spark, sf_dir).groupBy(F.col("c1").alias("segment")).pivot("c0", [0, 6]).count().select("segment", F.coalesce("0", F.lit(0)).alias("n0"), F.coalesce("6", F.lit(0)).alias("n6"))

    @add("rel_union_sites", " UNION ALL ".join(f"(SELECT '{w.name}' AS site, count(*) AS n FROM ({w.rows_sql()}))" for w in (wl.W2, wl.W3, wl.W5)))
    def union(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = None
        for w in (wl.W2, wl.W3, wl.W5):
            one = src.rows(spark, sf_dir, w).agg(F.lit(w.name).alias("site"), F.count(F.lit(1)).alias("n"))
            out = one if out is None else out.unionByName(one)
        return out

    @add("rel_parse_url_pages", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]*)', 1) AS host, CAST(strlen(html) AS INT) AS n FROM pages")
    def parse_url(spark: SparkSession, sf_dir: str) -> DataFrame:
        return table(spark, sf_dir, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.octet_length("html").alias("n"))

    @add("rel_date_parts", "SELECT CAST(year(l_shipdate) AS INT) AS y, CAST(month(l_shipdate) AS INT) AS m, count(*) AS n FROM lineitem GROUP BY 1, 2")
    def dates(spark: SparkSession, sf_dir: str) -> DataFrame:
        return table(spark, sf_dir, "lineitem").groupBy(F.year("l_shipdate").alias("y"), F.month("l_shipdate").alias("m")).agg(F.count(F.lit(1)).alias("n"))

    @add("rel_conversation_growth", "SELECT conv_id, turn, CAST(sum(strlen(text)) OVER (PARTITION BY conv_id ORDER BY turn) AS BIGINT) AS o FROM conversations")
    def growth(spark: SparkSession, sf_dir: str) -> DataFrame:
        """Conversations as growing responses: observed bytes by turn."""
        return table(spark, sf_dir, "conversations").select("conv_id", "turn", F.sum(F.octet_length("text")).over(Window.partitionBy("conv_id").orderBy("turn")).alias("o"))

    @add("rel_longest_empty_run", on_t(wl.W1, "SELECT max(empty_run) AS longest FROM t"))
    def longest(spark: SparkSession, sf_dir: str) -> DataFrame:
        return crawl.run(spark, sf_dir, wl.W1).agg(F.max("empty_run").alias("longest"))

    @add("rel_udtf_plan", f"SELECT query_idx, c0, c1 FROM ({plan_sql(wl.W5.sizes, 14)})")
    def udtf(spark: SparkSession, sf_dir: str) -> DataFrame:
        """A plan from SQL, through the registered table function."""
        from formharvest.functions.sql import register

        register(spark)
        return spark.sql("SELECT query_idx, coords[0] AS c0, coords[1] AS c1 FROM form_plan(array(7, 4), 14, 'diagonal', 7)")
