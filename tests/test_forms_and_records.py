"""Form parsing and encoding, record boundaries, rendering, repositories, live crawls, streams, plans as executed."""

import random

import pytest
from pyspark.sql import functions as F

from formharvest import fixtures, forms
from formharvest import workloads as wl
from formharvest.functions import html as fh
from formharvest.operators import crawl, dedupe, estimate
from formharvest.operators.stopping import StopPolicy
from formharvest.plans import samples
from formharvest.session import scratch
from formharvest.sources import table_source as src
from formharvest.streaming import live

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def parsed(spark):
    return forms.parse_forms(spark.createDataFrame(fixtures.PAGES, "page_id long, url string, html string"))


def test_sheet_form():
    form = forms.parse_form_html(fixtures.SHEETS, "http://x.example.com/a/b.html")[0]
    assert form["n_fields"] == 6 and form["action_url"] == "http://x.example.com/sheets" and form["method"] == "GET"
    assert [f["kind"] for f in form["fields"]] == ["text", "select", "checkbox", "text", "select", "hidden"]
    assert form["fields"][1]["choices"][1]["value"] == form["fields"][1]["default"] == "fen & marsh" and form["fields"][0]["max_length"] == 8


def test_odd_pages():
    assert forms.parse_form_html(fixtures.BROKEN) == [] and forms.parse_form_html("") == []
    two = forms.parse_form_html("<form action=a><input name=x><form action=b><select name=s><option selected>u<option>v")
    assert [f["n_fields"] for f in two] == [1, 1] and two[1]["fields"][0]["default"] == "u"
    order = forms.parse_form_html(fixtures.ORDER)[0]
    assert order["method"] == "POST" and [len(f["choices"]) for f in order["fields"]] == [3, 2, 2, 2]


def test_round_trip_of_saved_forms(spark, parsed):
    path = scratch(spark, "forms")
    forms.save_forms(parsed, path)
    assert sorted(map(repr, forms.load_forms(spark, path).collect())) == sorted(map(repr, parsed.collect()))


def test_encode_and_decode(spark, parsed):
    url = {r["form_id"]: r["url"] for r in forms.encode_get(parsed, F.create_map(F.lit("habitat"), F.lit("cedar=west&é ö"))).collect()}[1000]
    back = spark.createDataFrame([(url.split("?")[1],)], "q string").select(forms.decode_query("q").alias("m")).head()["m"]
    assert back["habitat"] == "cedar=west&é ö" and back["sheet"] == "2" and back["taxon"] == ""


def test_text_values(spark, parsed):
    values = spark.createDataFrame([(1000, "taxon", "short"), (1000, "taxon", "much too long"), (1000, "note", "x")], "form_id long, name string, value string")
    got = {r["name"]: r["choices"] for r in forms.with_text_values(parsed, values).collect()}
    assert got == {"taxon": ["short"], "note": ["x"]}


PIECES = [
    ("<table><tr><td>a</td></tr><tr><td>b</td></tr></table>tail", ["a", "b", "tail"]),
    ("one<P class='x'>two<p/>three<HR size=1>four</blockquote>five", ["one", "two", "three", "four", "five"]),
    ("<b>whole</b> page</html>", ["whole page"]),
    ("no tags at all", ["no tags at all"]),
    ("<pre>x</pre><param>y", ["x y"]),
    ("", []),
    (None, []),
]


@pytest.mark.parametrize("html,want", PIECES)
def test_segments(spark, html, want):
    got = fh.segment(spark.createDataFrame([(1, html)], "query_idx long, html string")).orderBy("rec_no").collect()
    assert [r["text"] for r in got] == want


def test_scripts_may_be_dropped(spark):
    page = spark.createDataFrame([("<script>var t='</p>';</script><style>p{}</style><!-- c --><p>text",)], "html string")
    assert [r["text"] for r in fh.segment(page, drop_script=True).collect()] == ["text"]
    assert len(fh.segment(page, algo="xxhash64x2").head()["fp"].split("-")) == 2


def test_next_links_and_phrases(spark):
    rows = spark.createDataFrame([("<a href='x'>y</a><a class=b href=\"p?2\"> Next page</a>",), ("<button>more</button>",), ("<a href=\"z\">previous</a>",)], "html string")
    assert [r[0] for r in rows.select(fh.next_link("html")).collect()] == ["p?2", "#button", None]


def test_logical_page_carries_tails(spark):
    pages = spark.createDataFrame([(1, 1, "<tr>a</tr><tr>b"), (1, 2, "c</tr>d</tr>"), (1, 3, "e")], "query_idx long, page_no int, html string")
    want = [r["text"] for r in fh.segment(spark.createDataFrame([(1, "<tr>a</tr><tr>bc</tr>d</tr>e")], "query_idx long, html string")).collect()]
    assert sorted(r["text"] for r in fh.segment(fh.logical_page(pages)).collect()) == sorted(want)
    assert len(fh.segment(fh.logical_page(pages, carry_tail=False)).collect()) == len(want) + 1


def test_first_occurrence_equals_the_sequential_process(spark):
    rng = random.Random(5)
    rows = [(q, 1, r, rng.randint(1, 9), f"f{rng.randint(0, 30)}") for q in range(20) for r in range(6)]
    rng.shuffle(rows)
    got = {r["fp"]: (r["first_query_idx"], r["first_rec_no"]) for r in dedupe.first_occurrence(spark.createDataFrame(rows, "query_idx long, page_no int, rec_no int, n_bytes long, fp string")).collect()}
    want: dict = {}
    for q, _, r, _, fp in sorted(rows):
        want.setdefault(fp, (q, r))
    assert got == want


def test_repository_table(spark):
    name = "repo_" + scratch(spark, "t").rpartition("-")[2][:8]
    rows = spark.createDataFrame([("a", 1), ("b", 2)], "fp string, first_query_idx long")
    dedupe.save_repository(rows, name, 2)
    records = spark.createDataFrame([(5, 1, 1, 3, "b"), (5, 1, 2, 4, "c")], "query_idx long, page_no int, rec_no int, n_bytes long, fp string")
    assert [r["fp"] for r in dedupe.new_records(records, dedupe.load_repository(spark, name)).collect()] == ["c"]
    spark.sql(f"DROP TABLE {name}")


def test_any_is_an_equality_join_and_filters_reach_the_scan(spark):
    plan = samples.plan_diagonal_random(spark, wl.W3.sizes)
    text = src.answer(src.rows(spark, SF, wl.W3), plan, wl.W3)._jdf.queryExecution().toString()
    assert "BroadcastHashJoin" in text and "NestedLoop" not in text and "Cartesian" not in text
    text = src.rows(spark, SF, wl.W1)._jdf.queryExecution().toString()
    assert "text:string" not in text and "quality:" not in text  # columns that the form doesn't need aren't read
    from dataclasses import replace

    text = src.rows(spark, SF, replace(wl.W2, where="s_acctbal > 0"))._jdf.queryExecution().toString()
    assert "GreaterThan(s_acctbal,0.0)" in text.split("PushedFilters")[1]
    big = src.answer(src.rows(spark, SF, wl.W3), plan, wl.W3, small=False).count()
    assert big == src.answer(src.rows(spark, SF, wl.W3), plan, wl.W3).count()


def test_permuting_the_plan_keeps_the_total(spark):
    totals = {seed: crawl.simulate(spark, SF, wl.W2, samples.plan_diagonal_random(spark, wl.W2.sizes, None, seed)).agg(F.sum("u")).head()[0] for seed in (1, 2)}
    regular = crawl.simulate(spark, SF, wl.W2, samples.plan_regular(spark, wl.W2.sizes)).agg(F.sum("u")).head()[0]
    assert set(totals.values()) == {regular}


def test_default_decisions(spark):
    assert crawl.decide_default(spark, SF, wl.W3).head()["complete"] and crawl.truth(spark, SF, wl.W3).head()["truly_complete"]
    assert not crawl.decide_default(spark, SF, wl.W4).head()["complete"] and not crawl.truth(spark, SF, wl.W4).head()["truly_complete"]


def test_live_crawl_equals_the_simulation(spark):
    source = src.rows(spark, SF, wl.W2).cache()
    fetch = lambda batch: src.answer(source, batch, wl.W2).select("query_idx", "rec")
    state = crawl.LiveState(scratch(spark, "repo"), scratch(spark, "log"))
    got = crawl.live(spark, wl.W2, fetch, state, StopPolicy(max_queries=60)).orderBy("query_idx").collect()
    want = crawl.run(spark, SF, wl.W2).filter("query_idx <= 69").orderBy("query_idx").collect()
    assert [(r["query_idx"], r["u"], r["is_new"]) for r in got] == [(r["query_idx"], r["u"], r["is_new"]) for r in want]
    directed = crawl.LiveState(scratch(spark, "repo"), scratch(spark, "log"))
    t = crawl.live(spark, wl.W2, fetch, directed, StopPolicy(), directed=True, max_cycles=3)
    assert t.count() == 69 and t.select("coords").distinct().count() == 69


def test_stream_restart_changes_nothing_and_late_queries_are_kept(spark, tmp_path):
    schema = "query_idx long, fp string, n_bytes long"
    folder, repository, state = str(tmp_path / "in"), scratch(spark, "repo"), scratch(spark, "state")
    spark.createDataFrame([(1, "a", 5), (2, "b", 6), (2, "a", 5)], schema).coalesce(1).write.parquet(folder)
    run = lambda: live.follow(live.responses(spark, folder, schema), repository, state).awaitTermination()
    run()
    run()
    first = {r["fp"]: r["first_query_idx"] for r in live.load_absorbed(spark, repository).collect()}
    assert first == {"a": 1, "b": 2}
    spark.createDataFrame([(0, "a", 5), (0, "c", 7)], schema).coalesce(1).write.mode("append").parquet(folder)
    run()
    again = {r["fp"]: r["first_query_idx"] for r in live.load_absorbed(spark, repository).collect()}
    assert again == {"a": 1, "b": 2, "c": 0}  # in a stream the first arrival keeps a record


def test_stream_stop_signal(spark, tmp_path):
    plan = samples.plan_diagonal_random(spark, [4, 3])
    rows = spark.createDataFrame([(i, f"f{i}", 100) for i in range(1, 9)], "query_idx long, fp string, n_bytes long")
    fired = []
    act = live.stop_when(plan, 12, 4, StopPolicy(max_queries=4), scratch(spark, "repo"), 1, lambda: fired.append(1))
    act(rows.filter("query_idx <= 3"), 0)
    assert not fired
    act(rows.filter("query_idx > 3"), 1)
    assert fired


def test_running_state_in_any_order_of_arrival(spark, tmp_path):
    """Rows of one form over several Arrow batches and micro-batches, not in the order of the queries."""
    from formharvest.streaming.queries import drain

    schema, folder = "form_id long, query_idx long, u long", str(tmp_path / "in")
    parts = [[(1, 9, 0), (1, 7, 5), (1, 8, 0), (1, 6, 0), (2, 3, 0), (3, 1, None)], [(1, 2, 0), (2, 1, 4), (1, 10, 0), (2, 5, 0), (1, 1, 3)], [(2, 4, 7), (2, 2, 0)]]
    for rows in parts:
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(folder)
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "2")
    try:
        rows = drain(live.running_state(live.responses(spark, folder, schema)), "update").collect()
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)
    last = {r["form_id"]: tuple(r)[1:] for r in sorted(rows, key=lambda r: r["seen"])}
    assert last == {1: (7, 2, 8, 3), 2: (5, 2, 11, 1), 3: (1, 0, None, 1)}


def test_bounded_stream_state_plan(spark, tmp_path):
    folder = str(tmp_path / "ev")
    spark.createDataFrame([(1, "a")], "id long, fp string").withColumn("at", F.current_timestamp()).write.parquet(folder)
    stream = live.responses(spark, folder, "id long, fp string, at timestamp")
    assert live.dedupe_bounded(stream, ["fp"], "at", "1 hour").isStreaming


def test_trajectory_of_two_forms_side_by_side(spark):
    a, b = crawl.simulate(spark, SF, wl.W2), crawl.simulate(spark, SF, wl.W2B)
    both = estimate.trajectory(a.unionByName(b), 184, 23)
    alone = estimate.trajectory(a, 184, 23)
    assert [r["d"] for r in both.filter("form_id = 2").orderBy("query_idx").collect()] == [r["d"] for r in alone.orderBy("query_idx").collect()]


def test_multiple_selection(spark, parsed):
    own = parsed.filter("form_id = 6000")
    assert [(r["cardinality"], r["choices"]) for r in forms.bounded_factors(own).collect()] == [(3, ["x", "y", "z"])]
    choices = forms.bounded_factors(own, subsets=True).head()["choices"]
    assert sorted(tuple(filter(None, c.split(forms.JOINT))) for c in choices) == sorted([(), ("x",), ("y",), ("z",), ("x", "y"), ("x", "z"), ("y", "z"), ("x", "y", "z")])
    assert forms.parse_form_html('<form><select name=s multiple><option selected>a<option>b<option selected>c</select>')[0]["fields"][0]["default"] == f"a{forms.JOINT}c"


@pytest.mark.parametrize("w,halts", [(wl.W3, True), (wl.W4, False), (wl.W2, False)], ids=["complete", "capped", "none"])
def test_three_phases_live(spark, w, halts):
    """Each planned query is asked once, the default first; results are those of the simulation; a repeated cycle changes nothing."""
    source = src.rows(spark, SF, w).cache()
    asked = spark.sparkContext.accumulator(0)

    def client(rows):
        for batch in rows:
            asked.add(len(batch))
            yield batch

    def fetch(batch):
        # one call of the client for each planned query; its answers follow
        called = batch.mapInPandas(client, batch.schema)
        return src.answer(source, called, w).select("query_idx", "rec")

    default = (lambda: src.default_answer(source, w).select("rec")) if w.default != "none" else None
    state = crawl.LiveState(scratch(spark, "repo"), scratch(spark, "log"))
    policy = StopPolicy(max_queries=2 * w.batch)
    t = crawl.live(spark, w, fetch, state, policy, default=default)
    got = t.orderBy("query_idx").collect()
    last = w.batch if halts else 2 * w.batch
    assert len(got) == last == asked.value
    want = crawl.run(spark, SF, w).filter(F.col("query_idx") <= last).orderBy("query_idx").collect()
    assert [(r["u"], r["returned"], r["o"], r["d"]) for r in got] == [(r["u"], r["returned"], r["o"], r["d"]) for r in want]
    said = crawl.three_phase(spark, SF, w, policy).head()
    assert (said["complete"], said["stop_idx"]) == (halts, last) and said["bytes"] == got[-1]["o"]
    again = crawl.live(spark, w, fetch, state, policy, default=default).orderBy("query_idx").collect()  # all done already
    assert again == got and asked.value == last
    if not halts:  # a crash between the records and the log of cycle 2
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(state.entries(2))
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
        assert crawl.live(spark, w, fetch, state, policy, default=default).orderBy("query_idx").collect() == got and asked.value == last + w.batch
    source.unpersist()


def test_fetch_follows_all_links_without_a_bound_and_says_where_it_cut(spark):
    from formharvest.sources import fetch as f

    def client(url):
        page = int(url.rpartition("=")[2])
        return 200, 5, f'<a href="?page={page + 1 if page < 1200 else 3}">Next</a>'

    asked = spark.createDataFrame([(1, 1, "http://a.example.com/x?page=1")], "form_id long, query_idx long, url string")
    rows = f.fetch(asked, client, sites=1).collect()
    assert len(rows) == 1200 and not any(r["cut"] for r in rows)  # the last page's link goes back to a page already read
    cut = f.fetch(asked, client, max_links=4, sites=1).orderBy("page_no").collect()
    assert [r["cut"] for r in cut] == [False] * 4 + [True]


def test_set_distances_by_hand(spark):
    sizes = [5, 4, 3]
    chosen = samples.plan_diagonal_random(spark, sizes, 7)
    picks = [r["coords"] for r in chosen.collect()]
    far = lambda a, b: sum(x != y for x, y in zip(a, b))
    for r in samples.set_distances(samples.plan_exhaustive(spark, sizes), chosen).collect():
        assert r["min_distance"] == min(far(r["coords"], p) for p in picks) and r["sum_distance"] == sum(far(r["coords"], p) for p in picks)


def test_the_covering_plan_is_exact_within_its_limit(spark):
    rows = samples.plan_covering(spark, [4, 3, 3], 20).orderBy("query_idx").collect()
    assert [r["coords"] for r in rows] == samples.greedy([4, 3, 3], 20, 7)
    assert samples.plan_covering(spark, [4, 3, 3], 20, limit=10).orderBy("query_idx").collect() == samples.plan_diagonal_random(spark, [4, 3, 3], 20).orderBy("query_idx").collect()
