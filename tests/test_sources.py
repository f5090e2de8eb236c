"""Files, fetching, SQL functions."""

from pyspark.sql import functions as F

from formharvest.functions.sql import register
from formharvest.plans import samples
from formharvest.session import scratch
from formharvest.sources import fetch, files, table_source


def test_fetch_follows_links_and_reports_failures(spark):
    def client(url):
        if "bad" in url:
            return 500, 10, ""
        if "slow" in url:
            return 200, 99_000, '<a href="?p=2">next</a>'
        page = int(url.rpartition("=")[2])
        return 200, 5, f"<p>{page}" + (f'<a href="?q=1&p={page + 1}">Next</a>' if page < 3 else "")

    asked = spark.createDataFrame([(1, 1, "http://a.example.com/x?q=1&p=1"), (1, 2, "http://a.example.com/bad"), (1, 3, "http://b.example.com/slow")], "form_id long, query_idx long, url string")
    got = {(r["query_idx"], r["page_no"]): r["status"] for r in fetch.fetch(asked, client, sites=2).collect()}
    assert got == {(1, 1): 200, (1, 2): 200, (1, 3): 200, (2, 1): 500, (3, 1): 200}


def test_files(spark, tmp_path):
    (tmp_path / "a.html").write_text("<p>one\n<p>two")
    assert [r["html"] for r in files.read_saved_pages(spark, str(tmp_path / "a.html")).collect()] == ["<p>one\n<p>two"]
    plan, path = samples.plan_diagonal_random(spark, [3, 2]), scratch(spark, "plan")
    files.write_plan_csv(plan, path)
    assert sorted(map(tuple, files.read_plan_csv(spark, path).collect())) == sorted(map(tuple, plan.collect()))
    records = spark.createDataFrame([(1, "a"), (2, "b")], "form_id long, fp string")
    for layout in ("parquet", "orc"):
        out = scratch(spark, layout)
        files.write_records(records, out, layout)
        assert spark.read.format(layout).load(out).filter("form_id = 2").head()["fp"] == "b"
    report = scratch(spark, "report")
    files.write_report(records, report)
    assert spark.read.json(report).count() == 2


def test_sql_functions(spark):
    register(spark)
    assert spark.sql("SELECT hamming(array(1, 2, 3), array(1, 0, 0)) AS d").head()["d"] == 2
    rows = spark.sql("SELECT * FROM form_plan(array(7, 4), 7, 'stochastic', 1)").collect()
    assert len({r["coords"][0] for r in rows}) == 7
    t = spark.createDataFrame([(1, i, x) for i, x in enumerate([True, False, False, True, False])], "f int, i int, is_new boolean").coalesce(1)
    t.createOrReplaceTempView("flags")
    assert spark.sql("SELECT longest_empty_run(is_new) AS n FROM flags GROUP BY f").head()["n"] == 2


def test_plan_without_default(spark):
    p = samples.without_default(samples.plan_diagonal_random(spark, [4, 3]), [1, 1], [4, 3])
    rows = p.orderBy("query_idx").collect()
    assert [r["query_idx"] for r in rows] == list(range(1, 12)) and [1, 1] not in [r["coords"] for r in rows]
    assert p.filter(F.col("cycle") == 3).count() == 3


def test_ranges_of_a_large_answer_make_the_same_pages(spark):
    rows = [(q, f"r{i * 7 % 50:02d}", i * 3 - 40) for q in (1, 2) for i in range(50 * q)] + [(3, "twin", 5), (3, "other", 5)]
    answers = spark.createDataFrame(rows, "query_idx long, rec string, ord long")
    key = lambda df: sorted(tuple(r) for r in df.collect())
    whole, cut = table_source.paginate(answers, 7), table_source.paginate(answers, 7, span=10)
    assert key(whole) == key(cut)
    own = sorted((o, r) for q, r, o in rows if q == 2)
    assert [(o, r) for _, r, o, _, _ in sorted((tuple(x) for x in cut.filter("query_idx = 2").collect()), key=lambda x: (x[3], x[4]))] == own
