"""Registered queries moved onto the given tables, on small tables made by hand."""

import duckdb

import __spark_entry__ as entry
from formharvest import workloads as wl
from formharvest.plans import samples


def _customers(spark, tmp_path):
    """Customers of nations 0 to 5 in segment BUILDING only, one outside the form."""
    rows = [(10 + n, f"c{n}", n, 1.5 * n, "BUILDING") for n in range(6)] + [(20, "c0", 0, 7.0, "BUILDING"), (30, "far", 9, 1.0, "BUILDING"), (31, "machines", 1, 1.0, "MACHINERY")]
    spark.createDataFrame(rows, "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string").write.parquet(f"{tmp_path}/customer.parquet")
    size = lambda r: len(f"{r[0]}|{r[1]}|{int(r[3] * 100)}")
    return str(tmp_path), [(r[2], size(r)) for r in rows if r[2] < 7 and r[4] == "BUILDING"]


def test_compared_plans_are_asked_of_the_customers(spark, tmp_path):
    folder, held = _customers(spark, tmp_path)
    got = {r["method"]: r for r in entry.queries()["compare_plans_w5"](spark, folder).collect()}
    plans = {"random": samples.plan_random(spark, wl.W5.sizes, 7, 7), "regular": samples.plan_regular(spark, wl.W5.sizes, 7), "diagonal": samples.plan_diagonal_random(spark, wl.W5.sizes, 7), "stochastic": samples.plan_covering(spark, wl.W5.sizes, 7)}
    for method, plan in plans.items():
        asked = [tuple(r["coords"]) for r in plan.collect()]
        used = [[sum(c[0] == n for c in asked) for n in range(6)], [sum(c[1] == 1 for c in asked)]]
        back = [b for n, b in held if (n, 1) in asked]
        want = (sum(x.count(0) for x in used), max(max(x) - min(x) for x in used), len(back), sum(back))
        assert tuple(got[method][k] for k in ("uncovered", "worst_gap", "returned", "returned_bytes")) == want


def _covered(spark, tmp_path, name, plan):
    folder, held = _customers(spark, tmp_path)
    got = {r["factor_idx"]: r for r in entry.queries()[name](spark, folder).collect()}
    asked = [r["coords"] for r in plan.collect()]
    for j, choices in enumerate((range(6), [1])):
        uses = {v: sum(c[j] == v for c in asked) for v in choices}
        left = [b for n, b in held if not uses[(n, 1)[j]]]
        want = (len(uses), sum(n == 0 for n in uses.values()), min(uses.values()), max(uses.values()), max(uses.values()) - min(uses.values()), len(held), len(left), sum(left))
        assert tuple(got[j][k] for k in ("size", "uncovered", "least", "most", "gap", "records", "missed_records", "missed_bytes")) == want


def test_random_coverage_is_that_of_the_customers(spark, tmp_path):
    _covered(spark, tmp_path, "coverage_random_w5", samples.plan_random(spark, wl.W5.sizes, 7, 7))


def test_coverage_is_that_of_the_customers(spark, tmp_path):
    _covered(spark, tmp_path, "coverage_w5", samples.plan_diagonal_random(spark, wl.W5.sizes, 7))


def test_failures_are_those_of_the_events(spark, tmp_path):
    rows = [(1, 5, "view", 300.0), (2, 5, "error", 1.0), (3, 5, "click", 240.0), (4, 6, "error", 900.0), (0, 6, "view", 240.01), (5, 7, "view", 1.0), (6, 8, "view", None)]
    spark.createDataFrame(rows, "event_id long, user_id long, event_type string, value double").write.parquet(f"{tmp_path}/events.parquet")
    got = {r["form_id"]: (r["failures"], r["first_query"], r["first_reason"]) for r in entry.queries()["failures_w11"](spark, str(tmp_path)).collect()}
    assert got == {5: (2, 1, "timeout"), 6: (2, 0, "timeout")}


def _of_pages(spark, tmp_path, name):
    """Rows of a form query over six pages, which equal those of its SQL."""
    pages = [
        (6, "https://a.example.com/en/12?page=2&ref=x", "<!DOCTYPE html><body><script>var t='</p>'"), (7, "http://b.example.com/en/34#top", "<p>text<!-- open"), (8, "http://c.example.com", ""),
        (9, "http://d.example.com/fr/5/", "</form><option>y"), (10, "http://f.example.com/", "<p>none"), (11, "http://e.example.com/x.html", None),
    ]
    spark.createDataFrame(pages, "page_id long, url string, html string").write.parquet(f"{tmp_path}/pages.parquet")
    df = entry.queries()[name](spark, str(tmp_path))
    con = duckdb.connect()
    con.sql(f"CREATE VIEW pages AS SELECT * FROM '{tmp_path}/pages.parquet/*.parquet'")
    want = con.sql(entry.oracle_sql()[name])
    rows = [tuple(r) for r in df.select(want.columns).collect()]
    assert sorted(map(repr, rows)) == sorted(map(repr, want.fetchall()))
    return sorted(rows, key=repr)


def test_form_defaults_of_the_given_pages(spark, tmp_path):
    got = {r[0]: r[1:] for r in _of_pages(spark, tmp_path, "form_defaults")}
    nothing = (None, None, None)
    assert got == {6000: (6, "fen & marsh", None, None), 7000: (4, None, "m", "1"), 8000: (1, *nothing), 9000: (1, *nothing), 9001: (2, *nothing), 11000: (1, *nothing)}


def test_form_factors_of_the_given_pages(spark, tmp_path):
    got = _of_pages(spark, tmp_path, "form_factors")
    assert len(got) == 9 and {r[0] for r in got} == {6000, 7000, 9000, 11000} and (6000, 2, "altitude", 4) in got and (11000, 0, "tag", 3) in got


def test_form_fields_of_the_given_pages(spark, tmp_path):
    got = _of_pages(spark, tmp_path, "form_fields")
    assert len(got) == 15 and {r[0] for r in got} == {6000, 7000, 8000, 9000, 9001, 11000} and (9001, 1, "password", "text", "", None, 0) in got


def test_form_flags_of_the_given_pages(spark, tmp_path):
    got = {r[0]: r[2] for r in _of_pages(spark, tmp_path, "form_flags")}
    assert got == {6000: None, 7000: None, 8000: "required text", 9000: None, 9001: "login", 11000: None}


def test_form_get_chosen_of_the_given_pages(spark, tmp_path):
    assert _of_pages(spark, tmp_path, "form_get_chosen") == [(6000, "https://a.example.com/sheets?taxon=&habitat=dune%3Dgrey&typus=1&note=&altitude=low&sheet=2")]


def test_form_get_query_of_the_given_pages(spark, tmp_path):
    got = dict(_of_pages(spark, tmp_path, "form_get_query"))
    assert got == {6000: "https://a.example.com/sheets?taxon=&habitat=fen+%26+marsh&note=&altitude=low&sheet=2", 8000: "http://c.example.com/who?surname=", 9000: "http://d.example.com/fr/5/pick?colour=red", 11000: "http://e.example.com/by-tag?"}


def test_form_multiple_of_the_given_pages(spark, tmp_path):
    got = _of_pages(spark, tmp_path, "form_multiple")
    assert len(got) == 8 and {r[0] for r in got} == {11000} and (11000, "tag", 8, "x+z", "http://e.example.com/by-tag?tag=x&tag=z") in got


def test_form_post_body_of_the_given_pages(spark, tmp_path):
    assert _of_pages(spark, tmp_path, "form_post_body") == [(7000, "http://b.example.com/en/order.cgi", "size=m&fast=1"), (9001, "http://d.example.com/in", "user=&password=")]
