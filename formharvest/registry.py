"""All registered queries of the engine and their DuckDB counterparts, one pair per inventory item."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from formharvest import fixtures, forms
from formharvest import workloads as wl
from formharvest.functions import html as fh
from formharvest.operators import analysis, crawl, dedupe, estimate, stopping
from formharvest.operators.stopping import StopPolicy
from formharvest.oracles import ends, on_t, plan_sql, segment_sql, simulate_sql, strip_sql, trajectory_sql
from formharvest.plans import samples, space
from formharvest.sources import table_source as src
from formharvest.streaming import queries as streams
from formharvest.tables import table

Query = Callable[[SparkSession, str], DataFrame]
_QUERIES: dict[str, Query] = {}
_SQL: dict[str, str] = {}


def add(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def keep(f: Query) -> Query:
        _QUERIES[name] = f
        if sql is not None:
            _SQL[name] = sql
        return f

    return keep


def queries() -> dict[str, Query]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The dense workload's full trajectory."""
    return crawl.run(spark, sf_dir, wl.W2).drop("coords")


def r6(name: str, out: str | None = None):
    return F.round(F.col(name), 6).alias(out or name)


def flat(plan: DataFrame, n: int) -> list:
    """coords as columns c0.."""
    return [F.col("coords")[j].alias(f"c{j}") for j in range(n)]


def values_sql(columns: list[str], rows: list[tuple]) -> str:
    def lit(v: object) -> str:
        if v is None:
            return "NULL"
        if isinstance(v, bool):
            return str(v).lower()
        return str(v) if isinstance(v, (int, float)) else "'" + str(v).replace("'", "''") + "'"

    ids = "* REPLACE (CAST(form_id AS BIGINT) AS form_id)" if "form_id" in columns else "*"
    return f"SELECT {ids} FROM (VALUES {', '.join('(' + ', '.join(map(lit, r)) + ')' for r in rows)}) v({', '.join(columns)})"


# -- forms -------------------------------------------------------------------------------------------------


def _forms(spark: SparkSession) -> DataFrame:
    return forms.parse_forms(spark.createDataFrame(fixtures.PAGES, "page_id long, url string, html string"))


def _page_forms(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Forms of the given pages: none of these holds one, so the own form pages stand by turns, by page_id, before their HTML."""
    turn = F.pmod("page_id", F.lit(len(fixtures.PAGES))).cast("int") + 1
    own = F.element_at(F.array(*[F.lit(html) for _, _, html in fixtures.PAGES]), turn)
    return forms.parse_forms(table(spark, sf_dir, "pages").withColumn("html", F.concat(own, F.coalesce("html", F.lit("")))))


def page_forms_sql(columns: list[str], rows: list[tuple]) -> str:
    """What the forms of the own pages (form_id = turn * 1000 + position) give on the given pages; ``url`` is taken from the page's address."""
    plain = "regexp_extract(coalesce(p.url, ''), '^[^?#]*')"
    site, folder = f"regexp_extract({plain}, '^[a-z]+://[^/]*')", f"CASE WHEN regexp_matches({plain}, '^[a-z]+://[^/]*$') THEN {plain} || '/' ELSE regexp_extract({plain}, '^.*/') END"
    given = {"form_id": "p.page_id * 1000 + v.form_id % 1000", "url": f"CASE WHEN starts_with(v.url, '/') THEN {site} ELSE {folder} END || v.url"}
    own = ", ".join(f"{given.get(c, f'v.{c}')} AS {c}" for c in columns)
    n = len(fixtures.PAGES)
    return f"SELECT {own} FROM pages p JOIN ({values_sql(columns, rows)}) v ON (p.page_id % {n} + {n}) % {n} + 1 = v.form_id // 1000"


@add(
    "form_fields",
    page_forms_sql(
        ["form_id", "pos", "name", "kind", "default_value", "max_length", "n_choices"],
        [
            (1000, 0, "taxon", "text", "", 8, 0), (1000, 1, "habitat", "select", "fen & marsh", None, 6), (1000, 2, "typus", "checkbox", "", None, 2),
            (1000, 3, "note", "text", "", None, 0), (1000, 4, "altitude", "select", "low", None, 4), (1000, 5, "sheet", "hidden", "2", None, 1),
            (2000, 0, "size", "radio", "m", None, 3), (2000, 1, "gift", "checkbox", "", None, 2), (2000, 2, "fast", "checkbox", "1", None, 2), (2000, 3, "news", "checkbox", "", None, 2),
            (3000, 0, "surname", "text", "", None, 0), (4000, 0, "colour", "select", "red", None, 3), (4001, 0, "user", "text", "", None, 0), (4001, 1, "password", "text", "", None, 0), (6000, 0, "tag", "multiple", "", None, 3),
        ],
    ),
)
def form_fields(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _page_forms(spark, sf_dir).select("form_id", F.explode("fields").alias("f")).select("form_id", "f.pos", "f.name", "f.kind", F.col("f.default").alias("default_value"), "f.max_length", F.size("f.choices").alias("n_choices"))


@add("form_factors", page_forms_sql(["form_id", "factor_idx", "name", "cardinality"], [(1000, 0, "habitat", 6), (1000, 1, "typus", 2), (1000, 2, "altitude", 4), (2000, 0, "size", 3), (2000, 1, "gift", 2), (2000, 2, "fast", 2), (2000, 3, "news", 2), (4000, 0, "colour", 3), (6000, 0, "tag", 3)]))
def form_factors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return forms.bounded_factors(_page_forms(spark, sf_dir)).select("form_id", "factor_idx", "name", "cardinality")


@add(
    "form_multiple",
    page_forms_sql(["form_id", "name", "cardinality", "choice", "url"], [(6000, "tag", 8, c.replace("&", "+"), f"by-tag?{'&'.join('tag=' + v for v in c.split('&') if v)}") for c in ("", "x", "y", "z", "x&y", "x&z", "y&z", "x&y&z")]),
)
def form_multiple(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All selections of a multiple selection list, and the request of each."""
    own = _page_forms(spark, sf_dir).filter(F.exists("fields", lambda f: f["kind"] == "multiple"))
    rows = forms.bounded_factors(own, subsets=True, keep=("fields", "action_url")).select("form_id", "name", "cardinality", "fields", "action_url", F.explode("choices").alias("_c"))
    sent = forms.encode_pairs(forms.assignment("fields", F.create_map(F.col("name"), F.col("_c"))))
    return rows.select("form_id", "name", "cardinality", F.translate("_c", forms.JOINT, "+").alias("choice"), F.concat("action_url", F.lit("?"), sent).alias("url"))


@add("form_flags", page_forms_sql(["form_id", "needs_user", "reason"], [(1000, False, None), (2000, False, None), (3000, True, "required text"), (4000, False, None), (4001, True, "login"), (6000, False, None)]))
def form_flags(spark: SparkSession, sf_dir: str) -> DataFrame:
    return forms.form_flags(_page_forms(spark, sf_dir))


@add("form_defaults", page_forms_sql(["form_id", "n", "habitat", "size", "fast"], [(1000, 6, "fen & marsh", None, None), (2000, 4, None, "m", "1"), (3000, 1, None, None, None), (4000, 1, None, None, None), (4001, 2, None, None, None), (6000, 1, None, None, None)]))
def form_defaults(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = forms.default_assignment("fields")
    return _page_forms(spark, sf_dir).select("form_id", F.size(d).alias("n"), *[F.element_at(d, F.lit(k)).alias(k) for k in ("habitat", "size", "fast")])


@add(
    "form_get_query",
    page_forms_sql(
        ["form_id", "url"],
        [
            (1000, "/sheets?taxon=&habitat=fen+%26+marsh&note=&altitude=low&sheet=2"),
            (3000, "/who?surname="),
            (4000, "pick?colour=red"),
            (6000, "by-tag?"),
        ],
    ),
)
def form_get_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return forms.encode_get(_page_forms(spark, sf_dir).filter("method = 'GET'"))


@add("form_get_chosen", page_forms_sql(["form_id", "url"], [(1000, "/sheets?taxon=&habitat=dune%3Dgrey&typus=1&note=&altitude=low&sheet=2")]))
def form_get_chosen(spark: SparkSession, sf_dir: str) -> DataFrame:
    return forms.encode_get(_page_forms(spark, sf_dir).filter(F.exists("fields", lambda f: f["name"] == "habitat")), F.create_map(F.lit("habitat"), F.lit("dune=grey"), F.lit("typus"), F.lit("1")))


@add("form_post_body", page_forms_sql(["form_id", "url", "body"], [(2000, "order.cgi", "size=m&fast=1"), (4001, "/in", "user=&password=")]))
def form_post_body(spark: SparkSession, sf_dir: str) -> DataFrame:
    return forms.encode_post(_page_forms(spark, sf_dir).filter("method = 'POST'"))


@add("form_decode", "SELECT p_partkey, p_name AS name, p_type AS kind, CAST(p_size AS VARCHAR) AS size FROM part")
def form_decode(spark: SparkSession, sf_dir: str) -> DataFrame:
    pairs = F.array(*[F.struct(F.lit(n).alias("name"), F.col(c).cast("string").alias("value"), F.lit("select").alias("kind")) for n, c in (("name", "p_name"), ("kind", "p_type"), ("size", "p_size"))])
    sent = table(spark, sf_dir, "part").select("p_partkey", forms.encode_pairs(pairs).alias("q"))
    back = forms.decode_query("q")
    return sent.select("p_partkey", *[F.element_at(back, F.lit(k)).alias(k) for k in ("name", "kind", "size")])


@add("form_text_values", "SELECT 1000 AS form_id, 'taxon' AS name, count(DISTINCT p_name) AS cardinality, min(p_name) AS first_choice FROM part WHERE length(p_name) <= 8")
def form_text_values(spark: SparkSession, sf_dir: str) -> DataFrame:
    terms = table(spark, sf_dir, "part").select(F.lit(1000).cast("long").alias("form_id"), F.lit("taxon").alias("name"), F.col("p_name").alias("value")).distinct()
    own = forms.with_text_values(_forms(spark), terms)
    return own.select(F.col("form_id").cast("int"), "name", F.col("cardinality").cast("long").alias("cardinality"), F.element_at("choices", 1).alias("first_choice"))


@add("pages_with_form", "SELECT count(*) AS pages, CAST(coalesce(sum((lower(html) LIKE '%<form%')::INT), 0) AS BIGINT) AS with_form FROM pages")
def pages_with_form(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "pages").agg(F.count(F.lit(1)).alias("pages"), F.count_if(forms.has_form("html")).alias("with_form"))


# -- search space -------------------------------------------------------------------------------------------


def _sizes(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(w.name, w.sizes) for w in wl.ALL], "form string, sizes array<int>")


@add(
    "space_sizes",
    "SELECT form, CAST(product(s) AS BIGINT) AS n_combinations, CAST(max(s) AS INT) AS c, CAST(greatest(max(s), length(bin(CAST(product(s) AS BIGINT) - 1))) AS INT) AS batch,"
    " CAST(ceil(product(s) / greatest(max(s), length(bin(CAST(product(s) AS BIGINT) - 1)))) AS BIGINT) AS cycles FROM ("
    + values_sql(["form", "s"], [(w.name, s) for w in wl.ALL for s in w.sizes])
    + ") GROUP BY form",
)
def space_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return space.with_space(_sizes(spark)).select("form", "n_combinations", "c", "batch", "cycles")


@add("space_pow2", "SELECT CAST(k AS INT) AS factors, CAST(pow(2, k) AS BIGINT) AS n_combinations, CAST(greatest(2, k) AS INT) AS batch FROM range(1, 41) t(k)")
def space_pow2(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = spark.range(1, 41).select(F.col("id").cast("int").alias("factors"), F.array_repeat(F.lit(2), F.col("id").cast("int")).alias("sizes"))
    return space.with_space(rows).select("factors", "n_combinations", "batch")


@add(
    "hamming_pairs",
    "WITH p AS (SELECT k AS i, k // 4 AS a, k % 4 AS b FROM range(28) t(k)) SELECT x.i AS one, y.i AS two, CAST((x.a <> y.a)::INT + (x.b <> y.b)::INT AS INT) AS distance FROM p x JOIN p y ON x.i < y.i",
)
def hamming_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells = samples.plan_exhaustive(spark, wl.W5.sizes).select((F.col("query_idx") - 1).alias("i"), "coords")
    other = cells.select(F.col("i").alias("j"), F.col("coords").alias("other"))
    return cells.join(other, F.col("i") < F.col("j")).select(F.col("i").alias("one"), F.col("j").alias("two"), space.hamming("coords", "other").alias("distance"))


@add(
    "set_distance_w5",
    f"WITH chosen AS ({plan_sql(wl.W5.sizes, 4, None)}), p AS (SELECT k AS i, k // 4 AS a, k % 4 AS b FROM range(28) t(k)), d AS (SELECT i, (a <> c0)::INT + (b <> c1)::INT AS x FROM p CROSS JOIN chosen) "
    "SELECT i AS cell, CAST(min(x) AS INT) AS min_distance, CAST(sum(x) AS INT) AS sum_distance FROM d GROUP BY i",
)
def set_distance_w5(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells = samples.plan_exhaustive(spark, wl.W5.sizes).select((F.col("query_idx") - 1).alias("cell"), "coords")
    return samples.set_distances(cells, samples.plan_regular(spark, wl.W5.sizes, 4)).select("cell", "min_distance", "sum_distance")


# -- plans ----------------------------------------------------------------------------------------------------


def _plan_query(name: str, sizes: list[int], make: Callable[[SparkSession], DataFrame], sql: str | None) -> None:
    add(name, sql)(lambda spark, sf_dir: (lambda p: p.select("query_idx", "cycle", *flat(p, len(sizes))))(make(spark)))


_s1, _s5, _s8 = wl.W1.sizes, wl.W5.sizes, wl.W8.sizes
_plan_query("plan_regular_w5", _s5, lambda s: samples.plan_regular(s, _s5), plan_sql(_s5, None, None))
_plan_query("plan_regular_w1", _s1, lambda s: samples.plan_regular(s, _s1), plan_sql(_s1, None, None))
_plan_query("plan_diag_random_w1", _s1, lambda s: samples.plan_diagonal_random(s, _s1), plan_sql(_s1))
_plan_query("plan_diag_random_w8", _s8, lambda s: samples.plan_diagonal_random(s, _s8), plan_sql(_s8))
_plan_query("plan_pow2_batch", [2] * 16, lambda s: samples.plan_diagonal_random(s, [2] * 16, 64), plan_sql([2] * 16, 64))
_plan_query("plan_exhaustive_w5", _s5, lambda s: samples.plan_exhaustive(s, _s5), "SELECT k + 1 AS query_idx, CAST((k + 7) // 7 AS INT) AS cycle, CAST(k // 4 AS INT) AS c0, CAST(k % 4 AS INT) AS c1 FROM range(28) t(k)")
_plan_query(
    "plan_random_w5", _s5, lambda s: samples.plan_random(s, _s5, 7, 7),
    "SELECT row_number() OVER (ORDER BY h) AS query_idx, 1 AS cycle, c0, c1 FROM (SELECT CAST(k // 4 AS INT) AS c0, CAST(k % 4 AS INT) AS c1, md5('7:' || (k // 4) || ',' || (k % 4)) AS h FROM range(28) t(k) ORDER BY h LIMIT 7)",
)


def greedy_sql(sizes: list[int], seed: int) -> str:
    """The exact covering plan of a two-factor form by recursion: each step takes a farthest cell, ties by hash."""
    a, b = sizes
    apart = f"list_transform(chosen, lambda c : (k // {b} <> c // {b})::INT + (k % {b} <> c % {b})::INT)"
    return f"""WITH RECURSIVE g(step, chosen) AS (SELECT 0, []::BIGINT[] UNION ALL SELECT step + 1, list_append(chosen, (
SELECT k FROM range({a * b}) t(k) WHERE NOT list_contains(chosen, k) ORDER BY coalesce(list_min({apart}), 3) DESC, coalesce(list_sum({apart}), 0) DESC, md5('{seed}:' || step || ':' || (k // {b}) || ',' || (k % {b})) LIMIT 1)) FROM g WHERE step < {a * b}),
picks AS (SELECT unnest(chosen) AS k, unnest(range(1, {a * b + 1})) AS query_idx FROM g WHERE step = {a * b})
SELECT CAST(7 AS BIGINT) AS form_id, query_idx, CAST((query_idx + {max(sizes) - 1}) // {max(sizes)} AS INT) AS cycle, CAST(k // {b} AS INT) AS c0, CAST(k % {b} AS INT) AS c1 FROM picks"""


@add("plan_stochastic_w5", greedy_sql(_s5, 7))
def plan_stochastic_w5(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = samples.plan_stochastic(spark, spark.createDataFrame([(7, _s5, 28)], "form_id long, sizes array<int>, count int"))
    return p.select("form_id", "query_idx", "cycle", *flat(p, 2))


@add("plan_next_batch", f"SELECT query_idx, c0, c1 FROM ({plan_sql(_s5)}) WHERE query_idx NOT IN (SELECT query_idx FROM ({plan_sql(_s5)}) WHERE query_idx <= 7 OR c0 = 3) ORDER BY query_idx LIMIT 7")
def plan_next_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = samples.plan_diagonal_random(spark, _s5)
    nxt = samples.next_batch(p, p.filter("query_idx <= 7 OR coords[0] = 3"), 7)
    return nxt.select("query_idx", *flat(nxt, 2))


def source_coverage_sql(plan: str, w: wl.Workload) -> str:
    """Uses of the choices that the source's rows have, and the rows of those without a use."""
    inside = " AND ".join(f"c{j} IS NOT NULL" for j in range(len(w.sizes)))
    parts = [f"SELECT CAST({j} AS INT) AS factor_idx, any_value(n) AS n, count(*) AS records, sum(b) AS bytes FROM (SELECT h.c{j} AS v, b, (SELECT count(*) FROM plan p WHERE p.c{j} = h.c{j}) AS n FROM held h) GROUP BY v" for j in range(len(w.sizes))]
    return f"""WITH plan AS ({plan}), held AS (SELECT *, strlen(rec) AS b FROM ({w.rows_sql()}) WHERE {inside}), u AS ({" UNION ALL ".join(parts)})
SELECT factor_idx, CAST(count(*) AS INT) AS size, count(*) FILTER (n = 0) AS uncovered, min(n) AS least, max(n) AS most, max(n) - min(n) AS gap, CAST(sum(records) AS BIGINT) AS records,
CAST(coalesce(sum(records) FILTER (n = 0), 0) AS BIGINT) AS missed_records, CAST(coalesce(sum(bytes) FILTER (n = 0), 0) AS BIGINT) AS missed_bytes FROM u GROUP BY 1"""


_random_w5 = _SQL["plan_random_w5"]


def _coverage_w5(spark: SparkSession, sf_dir: str, plan: DataFrame) -> DataFrame:
    """One plan over the customers' form."""
    cells = analysis.source_cells(src.rows(spark, sf_dir, wl.W5), len(_s5))
    return analysis.source_coverage(plan.select(F.lit("one").alias("method"), "coords"), cells).drop("method")


add("coverage_w5", source_coverage_sql(plan_sql(_s5, 7), wl.W5))(lambda spark, sf_dir: _coverage_w5(spark, sf_dir, samples.plan_diagonal_random(spark, _s5, 7)))
add("coverage_random_w5", source_coverage_sql(_random_w5, wl.W5))(lambda spark, sf_dir: _coverage_w5(spark, sf_dir, samples.plan_random(spark, _s5, 7, 7)))


@add("layout_pivot_w5", f"SELECT c1 AS row_choice, {', '.join(f'count(*) FILTER (c0 = {a}) AS a{a}' for a in range(7))} FROM ({plan_sql(_s5, 7, None)}) GROUP BY 1")
def layout_pivot_w5(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = samples.plan_regular(spark, _s5, 7)
    wide = p.select(*flat(p, 2)).groupBy(F.col("c1").alias("row_choice")).pivot("c0", list(range(7))).count().fillna(0)
    return wide.select("row_choice", *[F.col(str(a)).alias(f"a{a}") for a in range(7)])


# -- source and responses -----------------------------------------------------------------------------------------


def answers(spark: SparkSession, sf_dir: str, w: wl.Workload) -> tuple[DataFrame, DataFrame]:
    plan = samples.plan_diagonal_random(spark, w.sizes)
    return plan, src.answer(src.rows(spark, sf_dir, w), plan, w)


add("answer_w1", f"WITH {simulate_sql(wl.W1)} SELECT query_idx, rec FROM ans")(lambda spark, sf_dir: answers(spark, sf_dir, wl.W1)[1].select("query_idx", "rec"))
add("answer_any_w3", f"WITH {simulate_sql(wl.W3)} SELECT query_idx, rec FROM ans")(lambda spark, sf_dir: answers(spark, sf_dir, wl.W3)[1].select("query_idx", "rec"))
add("answer_any_w7", f"WITH {simulate_sql(wl.W7)} SELECT query_idx, count(*) AS n FROM ans GROUP BY 1")(lambda spark, sf_dir: answers(spark, sf_dir, wl.W7)[1].groupBy("query_idx").agg(F.count(F.lit(1)).alias("n")))

_policies = " UNION ALL ".join(
    f"SELECT '{p}' AS policy, count(*) AS n, coalesce(CAST(sum(strlen(rec)) AS BIGINT), 0) AS bytes FROM ({sql})"
    for p, sql in (("all", "SELECT rec FROM src"), ("restricted", "SELECT rec FROM src WHERE c0 = 1 AND c1 = 1"), ("capped", "SELECT rec FROM src ORDER BY ord LIMIT 100"), ("none", "SELECT rec FROM src WHERE false"))
)


@add("default_policies", f"WITH src AS ({wl.W3.rows_sql()}) {_policies}")
def default_policies(spark: SparkSession, sf_dir: str) -> DataFrame:
    from dataclasses import replace

    source, out = src.rows(spark, sf_dir, wl.W3), None
    for policy in ("all", "restricted", "capped", "none"):
        one = src.default_answer(source, replace(wl.W3, default=policy)).agg(F.lit(policy).alias("policy"), F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(F.octet_length("rec")), F.lit(0)).cast("long").alias("bytes"))
        out = one if out is None else out.unionByName(one)
    return out


_paged = "SELECT query_idx, rec, ord, CAST((rn - 1) // {size} + 1 AS INT) AS page_no, CAST((rn - 1) % {size} + 1 AS INT) AS rec_no FROM (SELECT *, row_number() OVER (PARTITION BY query_idx ORDER BY ord, rec) AS rn FROM ans)"
for _size in (10, 20):
    add(f"paginate_w2b_{_size}", f"WITH {simulate_sql(wl.W2B)} SELECT query_idx, page_no, rec_no, md5(rec) AS fp FROM ({_paged.format(size=_size)})")(
        lambda spark, sf_dir, size=_size: src.paginate(answers(spark, sf_dir, wl.W2B)[1], size).select("query_idx", "page_no", "rec_no", F.md5("rec").alias("fp"))
    )


def rendered(spark: SparkSession, sf_dir: str, w: wl.Workload, layout: str = "tr", ads: bool = False, size: int = 10, refine: bool = False) -> DataFrame:
    plan, got = answers(spark, sf_dir, w)
    return src.render_pages(src.paginate(got, size), plan, w, layout, ads, refine)


def render_sql(w: wl.Workload, ads: bool = False, size: int = 10) -> str:
    advert = "'<p>Offer ' || substr(md5(query_idx || ':' || page_no), 1, 12) || '<p>'" if ads else "''"
    return f"""WITH {simulate_sql(w)}, paged AS ({_paged.format(size=size)}),
body AS (SELECT query_idx, page_no, string_agg('<tr><td>' || rec || '</td></tr>', '' ORDER BY rec_no) AS body FROM paged GROUP BY 1, 2),
pg AS (SELECT p.query_idx, coalesce(b.page_no, 1) AS page_no, b.body, max(coalesce(b.page_no, 1)) OVER (PARTITION BY p.query_idx) AS n_pages FROM plan p LEFT JOIN body b ON p.query_idx = b.query_idx),
html AS (SELECT query_idx, page_no, n_pages, '<!DOCTYPE html><html><head><title>{w.name}</title></head><body><p>Listing of {w.name}<p>' || {advert} ||
  CASE WHEN body IS NULL THEN '<p>{src.NO_MATCH}<p>' ELSE '<table>' || body || '</table>' END ||
  CASE WHEN page_no < n_pages THEN '<a href="?q=' || query_idx || '&page=' || (page_no + 1) || '">Next</a>' ELSE '' END || '<p>{src.FOOTER}</body></html>' AS html FROM pg)"""


add("render_w2_md5", f"{render_sql(wl.W2)} SELECT query_idx, page_no, n_pages, md5(html) AS fp FROM html")(lambda spark, sf_dir: rendered(spark, sf_dir, wl.W2).select("query_idx", "page_no", "n_pages", F.md5("html").alias("fp")))
add("render_ads_w2_md5", f"{render_sql(wl.W2, ads=True)} SELECT query_idx, page_no, md5(html) AS fp FROM html")(lambda spark, sf_dir: rendered(spark, sf_dir, wl.W2, ads=True).select("query_idx", "page_no", F.md5("html").alias("fp")))
add("next_links", f"{render_sql(wl.W2B)} SELECT query_idx, page_no, CASE WHEN page_no < n_pages THEN '?q=' || query_idx || '&page=' || (page_no + 1) END AS target FROM html")(
    lambda spark, sf_dir: rendered(spark, sf_dir, wl.W2B).select("query_idx", "page_no", fh.next_link("html").alias("target"))
)
_latency = "2000 + ('0x' || substr(md5('{f}:' || query_idx || ':' || page_no), 1, 8))::BIGINT % 23001"
_requests = f"{render_sql(wl.W2B)} SELECT query_idx, count(*) AS requests, count(*) - 1 AS next_links, CAST(sum({_latency.format(f=3)}) AS BIGINT) AS elapsed_ms, CAST(sum(strlen(html)) AS BIGINT) AS html_bytes FROM html GROUP BY 1"
add("requests_per_query", _requests)(lambda spark, sf_dir: analysis.request_report(rendered(spark, sf_dir, wl.W2B), wl.W2B.form_id))
add("requests_paging_20_w3", _requests.replace(render_sql(wl.W2B), render_sql(wl.W3, size=20)).replace("'3:'", "'4:'"))(lambda spark, sf_dir: analysis.request_report(rendered(spark, sf_dir, wl.W3, size=20), wl.W3.form_id))
add("storage_w2b", f"SELECT CAST(3 AS BIGINT) AS form_id, CAST(sum(html_bytes) AS BIGINT) AS html_bytes, CAST(sum(requests) AS BIGINT) AS requests, max(next_links) AS most_links, CAST(min(elapsed_ms) AS BIGINT) AS least_ms, CAST(max(elapsed_ms) AS BIGINT) AS most_ms FROM ({_requests})")(
    lambda spark, sf_dir: analysis.request_report(rendered(spark, sf_dir, wl.W2B), 3).agg(
        F.lit(3).cast("long").alias("form_id"), F.sum("html_bytes").alias("html_bytes"), F.sum("requests").alias("requests"), F.max("next_links").alias("most_links"), F.min("elapsed_ms").alias("least_ms"), F.max("elapsed_ms").alias("most_ms")
    )
)


@add("logical_page_w2b", f"{render_sql(wl.W2B)}, whole AS (SELECT query_idx, string_agg(html, '' ORDER BY page_no) AS html FROM html GROUP BY 1) SELECT query_idx, count(*) AS records, CAST(sum(strlen(text)) AS BIGINT) AS bytes FROM ({segment_sql('whole', 'query_idx')}) GROUP BY 1")
def logical_page_w2b(spark: SparkSession, sf_dir: str) -> DataFrame:
    logical = fh.logical_page(rendered(spark, sf_dir, wl.W2B))
    return fh.segment(logical).groupBy("query_idx").agg(F.count(F.lit(1)).alias("records"), F.sum("n_bytes").alias("bytes"))


# -- records --------------------------------------------------------------------------------------------------------


def page_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Raw web pages as responses: one query per page, in page order."""
    return fh.segment(table(spark, sf_dir, "pages").select(F.col("page_id").alias("query_idx"), F.lit(1).alias("page_no"), "html"))


_seg = segment_sql("(SELECT page_id AS query_idx, html FROM pages)", "query_idx")
add("segment_pages", f"SELECT query_idx, count(*) AS records, CAST(sum(strlen(text)) AS BIGINT) AS bytes FROM ({_seg}) GROUP BY 1")(lambda spark, sf_dir: page_records(spark, sf_dir).groupBy("query_idx").agg(F.count(F.lit(1)).alias("records"), F.sum("n_bytes").alias("bytes")))


@add("segment_whole_doc", f"SELECT doc_id, md5({strip_sql('text')}) AS fp FROM documents WHERE {strip_sql('text')} <> ''")
def segment_whole_doc(spark: SparkSession, sf_dir: str) -> DataFrame:
    whole = table(spark, sf_dir, "documents").select("doc_id", F.concat("text", F.lit("</html>")).alias("html"))
    return fh.segment(whole).select("doc_id", "fp")


@add(
    "segment_sentences_docs",
    f"SELECT doc_id, count(*) AS sentences, count(DISTINCT t) AS different FROM (SELECT doc_id, {strip_sql('s')} AS t FROM (SELECT doc_id, unnest(string_split(regexp_replace(text, '([.!?])\\s+', '\\1' || chr(1), 'g'), chr(1))) AS s FROM documents)) WHERE t <> '' GROUP BY 1",
)
def segment_sentences_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = fh.segment(table(spark, sf_dir, "documents").select("doc_id", F.col("text").alias("html")), mode="sentence")
    return rows.groupBy("doc_id").agg(F.count(F.lit(1)).alias("sentences"), F.countDistinct("fp").alias("different"))


add("strip_pages", f"SELECT page_id, md5({strip_sql('html')}) AS fp, CAST(strlen({strip_sql('html')}) AS INT) AS n_bytes FROM pages")(
    lambda spark, sf_dir: table(spark, sf_dir, "pages").select("page_id", F.md5(fh.strip_tags("html")).alias("fp"), F.octet_length(fh.strip_tags("html")).alias("n_bytes"))
)
add("fingerprint_pages", f"SELECT query_idx, rec_no, md5(text) AS fp FROM ({_seg})")(lambda spark, sf_dir: page_records(spark, sf_dir).select("query_idx", F.col("rec_no").cast("long").alias("rec_no"), "fp"))
add("dup_groups_docs", "SELECT md5(line) AS fp, count(*) AS n, min(doc_id) AS first_query FROM (SELECT doc_id, trim(regexp_replace(unnest(string_split(text, chr(10))), '\\s+', ' ', 'g')) AS line FROM documents) WHERE line <> '' GROUP BY 1 HAVING count(*) > 1")(
    lambda spark, sf_dir: dedupe.duplicate_groups(
        table(spark, sf_dir, "documents").select(F.col("doc_id").alias("query_idx"), F.explode(F.split("text", "\n")).alias("l")).select("query_idx", F.trim(F.regexp_replace("l", r"\s+", " ")).alias("l")).filter("l <> ''").select("query_idx", F.md5("l").alias("fp"))
    )
)
add("exact_copies_docs", "SELECT md5(text) AS fp, count(*) AS n, min(doc_id) AS first_query FROM documents GROUP BY text HAVING count(*) > 1")(lambda spark, sf_dir: dedupe.duplicate_groups(table(spark, sf_dir, "documents").select(F.col("doc_id").alias("query_idx"), F.md5("text").alias("fp"))))
add("first_occurrence_pages", f"SELECT md5(text) AS fp, min(query_idx) AS first_query_idx FROM ({_seg}) GROUP BY text")(lambda spark, sf_dir: dedupe.first_occurrence(page_records(spark, sf_dir)).select("fp", "first_query_idx"))
add("new_records_pages", f"SELECT md5(text) AS fp, min(query_idx) AS first_query_idx FROM ({_seg}) GROUP BY text HAVING min(query_idx) >= 25")(
    lambda spark, sf_dir: dedupe.new_records(page_records(spark, sf_dir).filter("query_idx >= 25"), page_records(spark, sf_dir).filter("query_idx < 25")).select("fp", "first_query_idx")
)


@add("merge_repository_pages", f"SELECT count(DISTINCT text) AS records, CAST(sum(strlen(text)) AS BIGINT) AS bytes FROM (SELECT DISTINCT text FROM ({_seg}))")
def merge_repository_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two batches through the repository: what the first holds is dropped from the second, both are kept."""
    records = page_records(spark, sf_dir)
    held = dedupe.first_occurrence(records.filter("query_idx < 25"))
    both = held.unionByName(dedupe.new_records(records.filter("query_idx >= 25"), held))
    return both.agg(F.count(F.lit(1)).alias("records"), F.sum("n_bytes").alias("bytes"))


_relation = """, d AS (SELECT DISTINCT rec FROM ansd WHERE query_idx = 0), a AS (SELECT DISTINCT query_idx, rec FROM ansd WHERE query_idx > 0),
c AS (SELECT a.query_idx, count(*) AS n, count(d.rec) AS shared FROM a LEFT JOIN d ON a.rec = d.rec GROUP BY 1)
SELECT query_idx, n, shared, CASE WHEN n = shared AND n = (SELECT count(*) FROM d) THEN 'equal' WHEN n = shared THEN 'subsumed' WHEN shared > 0 THEN 'overlapping' ELSE 'disjoint' END AS relation FROM c"""
for _w in (wl.W3, wl.W4):
    add(f"relation_to_default_{_w.name}", f"WITH {simulate_sql(_w)}{_relation}")(
        lambda spark, sf_dir, w=_w: dedupe.relation_to_default(crawl.records_of(answers(spark, sf_dir, w)[1]), crawl.records_of(src.default_answer(src.rows(spark, sf_dir, w), w)))
    )
add("new_rows_w4", f"WITH {simulate_sql(wl.W4)} SELECT query_idx, count(*) AS new_rows FROM (SELECT ord, min(query_idx) AS query_idx FROM ans WHERE ord NOT IN (SELECT ord FROM ({'SELECT rec, ord FROM src ORDER BY ord LIMIT 100'})) GROUP BY ord) GROUP BY 1")(
    lambda spark, sf_dir: dedupe.new_rows(answers(spark, sf_dir, wl.W4)[1], src.default_answer(src.rows(spark, sf_dir, wl.W4), wl.W4), ["ord"])
)

# -- newness ----------------------------------------------------------------------------------------------------------


def run(spark: SparkSession, sf_dir: str, w: wl.Workload, **options: object) -> DataFrame:
    return crawl.run(spark, sf_dir, w, **options)


def _t(name: str, w: wl.Workload, select: str, columns: Callable[[DataFrame], DataFrame], rule: str = "combined") -> None:
    add(name, on_t(w, select, rule=rule))(lambda spark, sf_dir: columns(run(spark, sf_dir, w, rule=rule)))


_pick = lambda *names: lambda t: t.select(*names)
_t("unique_bytes_w1", wl.W1, "SELECT query_idx, u, returned FROM t", _pick("query_idx", "u", "returned"))
_t("new_size_w2b", wl.W2B, "SELECT query_idx, u, is_new FROM t", _pick("query_idx", "u", "is_new"), "size")
_t("new_order_w1", wl.W1, "SELECT query_idx, u, m, is_new FROM t", _pick("query_idx", "u", "m", "is_new"), "order")
_t("new_order_returned_w1", wl.W1, "SELECT query_idx, is_new FROM t", _pick("query_idx", "is_new"), "returned")
_t("new_combined_w1", wl.W1, "SELECT query_idx, is_new FROM t", _pick("query_idx", "is_new"))
_t("new_share_w1", wl.W1, "SELECT query_idx, is_new FROM t", _pick("query_idx", "is_new"), "share")
_t("new_share_w4", wl.W4, "SELECT query_idx, is_new FROM t", _pick("query_idx", "is_new"), "share")


def ads_records(spark: SparkSession, sf_dir: str, w: wl.Workload) -> DataFrame:
    """Per query: u, returned and the newly seen base rows, where every page also holds a changing advertisement."""
    plan, got = answers(spark, sf_dir, w)
    source = src.rows(spark, sf_dir, w)
    held = crawl.records_of(src.default_answer(source, w))
    records = fh.segment(src.render_pages(src.paginate(got), plan, w, ads=True).select("query_idx", "page_no", "html"))
    first = dedupe.first_occurrence(records).join(held.select("fp"), "fp", "left_anti")
    q = dedupe.unique_bytes(first, plan).join(records.groupBy("query_idx").agg(F.sum("n_bytes").alias("returned")), "query_idx", "left")
    fresh = dedupe.new_rows(got, src.default_answer(source, w), ["ord"])
    return q.join(fresh, "query_idx", "left").select(F.lit(w.form_id).cast("long").alias("form_id"), "query_idx", "cycle", "u", "returned", (F.coalesce("new_rows", F.lit(0)) > 0).alias("true_new"))


def ads_sql(w: wl.Workload) -> str:
    """CTEs up to b: the same."""
    c = w.batch
    return f"""{render_sql(w, ads=True)}, seg AS ({segment_sql('html', 'query_idx, page_no')}), held AS (SELECT rec FROM ansd WHERE query_idx = 0),
f AS (SELECT text, min(query_idx) AS query_idx FROM seg GROUP BY text), fb AS (SELECT query_idx, CAST(sum(strlen(text)) AS BIGINT) AS u FROM f WHERE text NOT IN (SELECT rec FROM held) GROUP BY 1),
rb AS (SELECT query_idx, CAST(sum(strlen(text)) AS BIGINT) AS returned FROM seg GROUP BY 1),
fresh AS (SELECT ord, min(query_idx) AS query_idx FROM ans WHERE ord NOT IN (SELECT ord FROM ansd WHERE query_idx = 0) GROUP BY ord),
a AS (SELECT p.query_idx, p.cycle, coalesce(fb.u, 0) AS u, rb.returned, p.query_idx IN (SELECT query_idx FROM fresh) AS true_new FROM plan p LEFT JOIN fb ON p.query_idx = fb.query_idx LEFT JOIN rb ON p.query_idx = rb.query_idx),
b AS (SELECT *, coalesce(min(u) OVER (ORDER BY query_idx ROWS BETWEEN {c} PRECEDING AND 1 PRECEDING), 0) AS m FROM a)"""


_from_ads = {"naive": "u > 0", "combined": "u >= 1000 OR u > m", "share": "u / returned >= 0.05"}
add("new_naive_ads", f"{ads_sql(wl.W3)} SELECT query_idx, u, u > 0 AS is_new, true_new FROM b")(lambda spark, sf_dir: ads_records(spark, sf_dir, wl.W3).select("query_idx", "u", estimate.new_naive().alias("is_new"), "true_new"))


@add("flag_confusion_w10", " UNION ALL ".join(f"({ads_sql(wl.W3)} SELECT '{r}' AS rule, count(*) FILTER (n AND true_new) AS hits, count(*) FILTER (n AND NOT true_new) AS false_new, count(*) FILTER (NOT n AND true_new) AS missed, count(*) FILTER (NOT n AND NOT true_new) AS quiet FROM (SELECT ({s}) AS n, true_new FROM b))" for r, s in _from_ads.items()))
def flag_confusion_w10(spark: SparkSession, sf_dir: str) -> DataFrame:
    q, out = ads_records(spark, sf_dir, wl.W3), None
    for rule in _from_ads:
        one = analysis.flag_confusion(q.withColumn("is_new", estimate.RULES[rule](wl.W3.batch))).select(F.lit(rule).alias("rule"), "hits", "false_new", "missed", "quiet")
        out = one if out is None else out.unionByName(one)
    return out


# -- estimates ----------------------------------------------------------------------------------------------------------

for _w in (wl.W3, wl.W4, wl.W4R, wl.W_ORDERS_ANY):
    _t(f"default_complete_{_w.name}", _w, f"SELECT NOT bool_or(is_new) AS complete FROM t WHERE query_idx <= {_w.batch}", lambda t, w=_w: estimate.default_is_complete(t, w.batch).select("complete"))
for _w in (wl.W3, wl.W4):
    add(f"default_subset_{_w.name}", f"WITH {simulate_sql(_w, _w.batch)} SELECT CAST({_w.form_id} AS BIGINT) AS form_id, (SELECT count(*) FROM ans WHERE rec NOT IN (SELECT rec FROM ansd WHERE query_idx = 0)) = 0 AS complete")(
        lambda spark, sf_dir, w=_w: estimate.default_is_complete_by_subset(
            dedupe.relation_to_default(
                crawl.records_of(src.answer(src.rows(spark, sf_dir, w), samples.plan_diagonal_random(spark, w.sizes, w.batch), w)), crawl.records_of(src.default_answer(src.rows(spark, sf_dir, w), w))
            ),
            w.form_id,
        )
    )
    _t(
        f"default_confidence_{_w.name}", _w,
        f"SELECT count(*) AS samples, count(*) FILTER (is_new) AS new_samples, round(CASE WHEN count(*) FILTER (is_new) = 0 THEN 1 - pow(1 - 0.95, 1 / count(*)) END, 6) AS upper FROM t WHERE query_idx <= {_w.batch}",
        lambda t, w=_w: estimate.default_confidence(t, w.batch).select("samples", "new_samples", r6("upper")),
    )
_t("p_cum_w1", wl.W1, "SELECT query_idx, round(p, 6) AS p FROM t", lambda t: t.select("query_idx", r6("p")))
_t("p_win_w1", wl.W1, "SELECT query_idx, round(p_win, 6) AS p_win FROM t", lambda t: t.select("query_idx", r6("p_win")))
_t("sigma_w1", wl.W1, "SELECT query_idx, round(sigma, 6) AS sigma FROM t", lambda t: t.select("query_idx", r6("sigma")))
_t("observed_w1", wl.W1, "SELECT query_idx, o FROM t", lambda t: t.select("query_idx", F.col("o").cast("long").alias("o")))
for _w in (wl.W1, wl.W2, wl.W2B, wl.W8):
    _t(f"estimate_{_w.name}", _w, "SELECT query_idx, round(d, 3) AS d, round(d_win, 3) AS d_win FROM t", lambda t: t.select("query_idx", F.round("d", 3).alias("d"), F.round("d_win", 3).alias("d_win")))
    _t(f"limit_{_w.name}", _w, "SELECT query_idx, round(d_limit, 3) AS d_limit FROM t", lambda t: t.select("query_idx", F.round("d_limit", 3).alias("d_limit")))
_t("completeness_w1", wl.W1, "SELECT query_idx, round(ratio, 6) AS ratio, round(ratio_limit, 6) AS ratio_limit, round(ratio_win, 6) AS ratio_win FROM t", lambda t: t.select("query_idx", r6("ratio"), r6("ratio_limit"), r6("ratio_win")))
_t(
    "accuracy_w1", wl.W1,
    "SELECT query_idx, round(o / (SELECT sum(u) FROM t), 6) AS true_share, round(abs(d - (SELECT sum(u) FROM t)) / (SELECT sum(u) FROM t), 6) AS error, d_limit >= (SELECT sum(u) FROM t) - 1e-6 AS limit_holds FROM t",
    lambda t: estimate.accuracy(t).select("query_idx", r6("true_share"), r6("error"), "limit_holds"),
)
for _name, _w in (("variance_by_cycle_w9", wl.W1), ("variance_by_cycle_w9_dense", wl.W2)):
    _t(
        _name, _w,
        "SELECT cycle, round(avg(d), 3) AS mean_cumulative, round(coalesce(stddev_samp(d), 0), 3) AS sd_cumulative, round(avg(d_win), 3) AS mean_windowed, round(coalesce(stddev_samp(d_win), 0), 3) AS sd_windowed FROM t GROUP BY 1",
        lambda t: estimate.variance_by_cycle(t).select("cycle", *[F.round(c, 3).alias(c) for c in ("mean_cumulative", "sd_cumulative", "mean_windowed", "sd_windowed")]),
    )
add("accuracy_source_w4", f"WITH {trajectory_sql(wl.W4)} SELECT query_idx, round(o / (SELECT sum(strlen(rec)) FROM src), 6) AS source_share FROM t")(
    lambda spark, sf_dir: estimate.accuracy(run(spark, sf_dir, wl.W4), src.rows(spark, sf_dir, wl.W4).agg(F.sum(F.octet_length("rec"))).head()[0]).select("query_idx", r6("source_share"))
)
add("embedded_forms_w2b", f"{render_sql(wl.W2B)} SELECT query_idx, count(*) AS pages, count(*) FILTER (n_pages > 1) AS embedded FROM html GROUP BY 1")(
    lambda spark, sf_dir: rendered(spark, sf_dir, wl.W2B, refine=True).groupBy("query_idx").agg(F.count(F.lit(1)).alias("pages"), F.count_if(forms.has_form("html")).alias("embedded"))
)
add("plan_without_default_w5", f"SELECT row_number() OVER (ORDER BY query_idx) AS query_idx, CAST((row_number() OVER (ORDER BY query_idx) + 6) // 7 AS INT) AS cycle, c0, c1 FROM ({plan_sql(_s5)}) WHERE NOT (c0 = 0 AND c1 = 0)")(
    lambda spark, sf_dir: (lambda p: p.select("query_idx", "cycle", *flat(p, 2)))(samples.without_default(samples.plan_diagonal_random(spark, _s5), [0, 0], _s5))
)
add("running_two_level_w1", on_t(wl.W1, "SELECT query_idx, o FROM t"))(lambda spark, sf_dir: estimate.running_sum_two_level(crawl.simulate(spark, sf_dir, wl.W1), "u", "o").select("query_idx", F.col("o").cast("long").alias("o")))


def _resources(spark: SparkSession, sf_dir: str) -> DataFrame:
    cost = analysis.request_report(rendered(spark, sf_dir, wl.W2), wl.W2.form_id)
    return estimate.preflight(cost.withColumn("form_id", F.lit(2).cast("long")), wl.W2.n, wl.W2.batch)


_cost = f"{render_sql(wl.W2)}, cost AS (SELECT query_idx, CAST(sum(strlen(html)) AS BIGINT) AS b, CAST(sum({_latency.format(f=2)}) AS BIGINT) AS t FROM html GROUP BY 1)"
add("space_req_w2", f"{_cost} SELECT round(184 * sum(b) / 23, 3) AS space_bytes FROM cost WHERE query_idx <= 23")(lambda spark, sf_dir: _resources(spark, sf_dir).select(F.round("space_bytes", 3).alias("space_bytes")))
add("time_req_w2", f"{_cost} SELECT round(sum(t) * (184 - 23) / 23, 3) AS remaining_ms FROM cost WHERE query_idx <= 23")(lambda spark, sf_dir: _resources(spark, sf_dir).select(F.round("remaining_ms", 3).alias("remaining_ms")))
add("preflight_w2", f"{_cost} SELECT CAST(2 AS BIGINT) AS form_id, count(*) AS samples, round(184 * sum(b) / 23, 3) AS space_bytes, round(sum(t) * (184 - 23) / 23, 3) AS remaining_ms FROM cost WHERE query_idx <= 23")(
    lambda spark, sf_dir: _resources(spark, sf_dir).select("form_id", "samples", F.round("space_bytes", 3).alias("space_bytes"), F.round("remaining_ms", 3).alias("remaining_ms"))
)

# -- stopping --------------------------------------------------------------------------------------------------------------


def stop_sql(w: wl.Workload, rules: list[tuple[str, str]], check: str = "cycle", extra: str = "") -> str:
    case = " ".join(f"WHEN {c} THEN '{r}'" for r, c in [*rules, ("exhausted", f"query_idx >= {w.n}")])
    at = ends(w) if check == "cycle" else "true"
    return f"WITH {trajectory_sql(w)}{extra} SELECT query_idx AS stop_idx, cycle AS stop_cycle, CASE {case} END AS reason, {w.n} - query_idx AS saved, round(({w.n} - query_idx) / {w.n}, 6) AS saved_share FROM {'tt' if extra else 't'} WHERE {at} AND CASE {case} END IS NOT NULL ORDER BY query_idx LIMIT 1"


def _stop(name: str, w: wl.Workload, policy: StopPolicy, rules: list[tuple[str, str]], more: Callable[[SparkSession, str, DataFrame], DataFrame] | None = None, extra: str = "") -> None:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        t = run(spark, sf_dir, w)
        t = more(spark, sf_dir, t) if more else t
        return stopping.first_stop(t, w.n, w.batch, policy).select("stop_idx", "stop_cycle", "reason", "saved", r6("saved_share"))

    add(name, stop_sql(w, rules, policy.check, extra))(query)


for _level in (80, 90, 95, 99):
    _stop(f"stop_share_{_level}_w1", wl.W1, StopPolicy(share=_level / 100), [("share", f"ratio >= {_level / 100}")])
_stop("stop_share_limit_w1", wl.W1, StopPolicy(share=0.8, basis="ratio_limit"), [("share", "ratio_limit >= 0.8")])
_stop("stop_share_80_w2", wl.W2, StopPolicy(share=0.8), [("share", "ratio >= 0.8")])
_stop("stop_queries", wl.W1, StopPolicy(max_queries=500), [("queries", "query_idx >= 500")])
_stop("stop_bytes", wl.W1, StopPolicy(max_bytes=4000), [("bytes", "o >= 4000")])
_stop("stop_empty_run_w1", wl.W1, StopPolicy(max_empty_run=20, check="query"), [("empty_run", "empty_run >= 20")])
_stop("stop_user_w2", wl.W2, StopPolicy(user_stop=100), [("user", "query_idx >= 100")])
_stop("first_stop_w1", wl.W1, StopPolicy(share=0.9, max_queries=1500, max_bytes=9000, max_empty_run=60), [("share", "ratio >= 0.9"), ("empty_run", "empty_run >= 60"), ("queries", "query_idx >= 1500"), ("bytes", "o >= 9000")])


def _spent(spark: SparkSession, sf_dir: str, t: DataFrame) -> DataFrame:
    cost = analysis.request_report(rendered(spark, sf_dir, wl.W2), wl.W2.form_id)
    w = Window.partitionBy("form_id").orderBy("query_idx")
    return t.join(cost, "query_idx").withColumns({"spent_ms": F.sum("elapsed_ms").over(w), "stored": F.sum("html_bytes").over(w)})


_spent_sql = f", c0s AS ({_cost} SELECT * FROM cost), tt AS (SELECT t.*, sum(c.t) OVER (ORDER BY t.query_idx) AS spent_ms, sum(c.b) OVER (ORDER BY t.query_idx) AS stored FROM t JOIN c0s c ON t.query_idx = c.query_idx)"
_stop("stop_time", wl.W2, StopPolicy(max_ms=1_000_000), [("time", "spent_ms >= 1000000")], _spent, _spent_sql)
_stop("stop_storage", wl.W2, StopPolicy(max_storage=30_000), [("storage", "stored >= 30000")], _spent, _spent_sql)

_GRID = [("s80", 0.8, None, None, None), ("s90", 0.9, None, None, None), ("s95", 0.95, None, None, None), ("q500", None, 500, None, None), ("b4k", None, None, 4000, None), ("e40", None, None, None, 40), ("mix", 0.9, 1000, 8000, 80)]
_grid_sql = values_sql(["policy", "share", "max_queries", "max_bytes", "max_empty_run"], _GRID)


@add("stop_grid_w1", f"WITH {trajectory_sql(wl.W1)}, g AS ({_grid_sql}), h AS (SELECT policy, query_idx, cycle, o, p, row_number() OVER (PARTITION BY policy ORDER BY query_idx) AS rn FROM t, g WHERE {ends(wl.W1)} AND (coalesce(ratio >= share, false) OR coalesce(query_idx >= max_queries, false) OR coalesce(o >= max_bytes, false) OR coalesce(empty_run >= max_empty_run, false) OR query_idx >= {wl.W1.n})) SELECT policy, query_idx AS stop_idx, cycle AS stop_cycle, o AS bytes, round(p, 6) AS next_chance FROM h WHERE rn = 1")
def stop_grid_w1(spark: SparkSession, sf_dir: str) -> DataFrame:
    grid = spark.createDataFrame(_GRID, "policy string, share double, max_queries long, max_bytes long, max_empty_run long")
    return stopping.stop_grid(run(spark, sf_dir, wl.W1), wl.W1.n, wl.W1.batch, grid).select("policy", "stop_idx", "stop_cycle", F.col("bytes").cast("long").alias("bytes"), r6("next_chance"))


def crossings_sql(w: wl.Workload) -> str:
    return f"WITH {trajectory_sql(w)}, l AS (SELECT unnest([0.8, 0.9, 0.95, 0.99, 1.0])::DOUBLE AS level) SELECT level, min(query_idx) AS query_idx, min(cycle) AS cycle FROM t, l WHERE {ends(w)} AND ratio >= level - 1e-12 GROUP BY 1"


for _w in (wl.W1, wl.W2, wl.W2B, wl.W_ORDERS):
    add(f"crossings_{_w.name}", crossings_sql(_w))(lambda spark, sf_dir, w=_w: stopping.crossings(run(spark, sf_dir, w), w.n, w.batch).select("level", "query_idx", "cycle"))
add("savings_w1", f"SELECT level, {wl.W1.n} - query_idx AS saved, round(({wl.W1.n} - query_idx) / {wl.W1.n}, 6) AS saved_share FROM ({crossings_sql(wl.W1)})")(
    lambda spark, sf_dir: stopping.crossings(run(spark, sf_dir, wl.W1), wl.W1.n, wl.W1.batch).select("level", (F.lit(wl.W1.n) - F.col("query_idx")).cast("long").alias("saved"), F.round((F.lit(wl.W1.n) - F.col("query_idx")) / wl.W1.n, 6).alias("saved_share"))
)

# -- outcomes ----------------------------------------------------------------------------------------------------------------


def _http(spark: SparkSession, w: wl.Workload) -> DataFrame:
    status, elapsed = src.faulty_status(w.form_id, F.col("query_idx"))
    return samples.plan_diagonal_random(spark, w.sizes).select(F.lit(w.form_id).cast("long").alias("form_id"), "query_idx", status.alias("status"), elapsed.alias("elapsed_ms"))


def http_sql(w: wl.Workload) -> str:
    h = f"('0x' || substr(md5('{w.form_id}:' || query_idx), 1, 8))::BIGINT"
    return f"SELECT query_idx, CASE WHEN {h} % 97 = 0 THEN 500 ELSE 200 END AS status, CASE WHEN {h} % 89 = 0 THEN 90000 ELSE 2000 + ('0x' || substr(md5('{w.form_id}:' || query_idx || ':1'), 1, 8))::BIGINT % 23001 END AS elapsed_ms FROM ({plan_sql(w.sizes)})"


def _event_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events as a log of requests: users stand for forms, an error for a server error, amounts for quarters of a second."""
    elapsed = F.floor(F.col("value") * 250).alias("elapsed_ms")
    return table(spark, sf_dir, "events").select(F.col("user_id").alias("form_id"), F.col("event_id").alias("query_idx"), F.when(F.col("event_type") == "error", 500).otherwise(200).alias("status"), elapsed)


add("failures_w11", "WITH b AS (SELECT user_id, event_id, CASE WHEN event_type = 'error' THEN 'http 500' WHEN floor(value * 250) > 60000 THEN 'timeout' END AS r FROM events) SELECT user_id AS form_id, count(*) AS failures, min(event_id) AS first_query, first(r ORDER BY event_id, r) AS first_reason FROM b WHERE r IS NOT NULL GROUP BY 1")(
    lambda spark, sf_dir: analysis.failure_report(_event_log(spark, sf_dir))
)


@add("outcome_w11", f"WITH {trajectory_sql(wl.W_ORDERS)}, h AS ({http_sql(wl.W_ORDERS)}) SELECT t.query_idx, CASE WHEN status >= 400 OR elapsed_ms > 60000 THEN 'failure' WHEN returned = 0 THEN 'no_records' WHEN (SELECT NOT bool_or(is_new) FROM t WHERE query_idx <= 25) THEN 'default_all' ELSE 'default_partial' END AS outcome FROM t JOIN h ON t.query_idx = h.query_idx")
def outcome_w11(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = wl.W_ORDERS
    t = run(spark, sf_dir, w)
    flags = estimate.default_is_complete(t, w.batch).join(analysis.needs_text_values(t, w.batch), "form_id")
    joined = t.join(F.broadcast(flags), "form_id").join(_http(spark, w).drop("form_id"), "query_idx")
    return joined.select("query_idx", analysis.outcome(F.col("status"), F.col("elapsed_ms"), F.col("returned"), F.col("complete"), F.col("needs_text")).alias("outcome"))


_small = f"{render_sql(wl.W2)}, seg AS ({segment_sql('html', 'query_idx')}), f AS (SELECT text, min(query_idx) AS query_idx FROM seg GROUP BY text), z AS (SELECT p.query_idx, coalesce((SELECT CAST(sum(strlen(text)) AS BIGINT) FROM f WHERE f.query_idx = p.query_idx), 0) AS u, p.query_idx IN (SELECT query_idx FROM ans) AS has_rows FROM plan p)"


def _residue(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Residues of rendered pages, headers and footers included."""
    plan, got = answers(spark, sf_dir, wl.W2)
    records = fh.segment(rendered(spark, sf_dir, wl.W2).select("query_idx", "page_no", "html"))
    q = dedupe.unique_bytes(dedupe.first_occurrence(records), plan)
    return q.join(got.select("query_idx").distinct().withColumn("has_rows", F.lit(True)), "query_idx", "left").select(F.lit(2).cast("long").alias("form_id"), "query_idx", "u", F.coalesce("has_rows", F.lit(False)).alias("has_rows"))


add("empty_constant", f"{_small} SELECT CAST(2 AS BIGINT) AS form_id, u AS residue, count(*) AS n FROM z WHERE u < 1000 GROUP BY u ORDER BY n DESC, residue LIMIT 1")(lambda spark, sf_dir: analysis.empty_constant(_residue(spark, sf_dir)))
add("empty_by_size_w2", f"{_small} SELECT (u <= 0) AS said_empty, NOT has_rows AS truly_empty, count(*) AS n FROM z GROUP BY 1, 2")(
    lambda spark, sf_dir: _residue(spark, sf_dir).groupBy(analysis.is_empty_result(F.col("u"), 0).alias("said_empty"), (~F.col("has_rows")).alias("truly_empty")).agg(F.count(F.lit(1)).alias("n"))
)
_refused = "SELECT query_idx, false AS no_match, true AS missing FROM (" + plan_sql(wl.W_SUPPLIER.sizes) + ")"
add("error_phrase", f"SELECT 'open' AS site, * FROM ({render_sql(wl.W2)} SELECT query_idx, query_idx NOT IN (SELECT query_idx FROM ans) AS no_match, false AS missing FROM html WHERE page_no = 1) UNION ALL SELECT 'refusing' AS site, * FROM ({_refused})")(
    lambda spark, sf_dir: phrases(rendered(spark, sf_dir, wl.W2), "open").unionByName(phrases(src.refusal_pages(samples.plan_diagonal_random(spark, wl.W_SUPPLIER.sizes), wl.W_SUPPLIER), "refusing"))
)


def phrases(pages: DataFrame, site: str) -> DataFrame:
    return pages.filter("page_no = 1").select(F.lit(site).alias("site"), "query_idx", fh.has_phrase("html", fh.NO_RECORD_PHRASES).alias("no_match"), fh.has_phrase("html", fh.MISSING_FIELD_PHRASES).alias("missing"))


_t("needs_text", wl.W2, "SELECT bool_and(returned = 0) AS needs_text FROM t WHERE query_idx <= 23", lambda t: analysis.needs_text_values(t, 23).select("needs_text"))


#: What a user supplies for the supplier form's required text: part of the name.
_TERMS = ["", "1", "22", "Supplier"]


@add(
    "required_text_w11",
    f"WITH src AS ({wl.W_SUPPLIER.rows_sql()}), plan AS ({plan_sql(wl.W_SUPPLIER.sizes)}), terms AS (SELECT unnest({_TERMS!r}) AS term),"
    " got AS (SELECT term, query_idx, count(*) AS n, sum(strlen(rec)) AS b FROM terms, plan p, src s WHERE (p.c0 = 0 OR p.c0 = s.c0) AND term <> '' AND contains(rec, term) GROUP BY 1, 2)"
    f" SELECT term, (SELECT count(*) FROM got g WHERE g.term = t.term AND query_idx <= {wl.W_SUPPLIER.batch}) = 0 AS needs_text, CAST(coalesce((SELECT sum(n) FROM got g WHERE g.term = t.term), 0) AS BIGINT) AS rows_returned, CAST(coalesce((SELECT sum(b) FROM got g WHERE g.term = t.term), 0) AS BIGINT) AS bytes FROM terms t",
)
def required_text_w11(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A source that refuses an empty text field, asked with nothing and with each value that a user supplies."""
    w, out = wl.W_SUPPLIER, None
    plan, source = samples.plan_diagonal_random(spark, w.sizes), src.rows(spark, sf_dir, w)
    for term in _TERMS:
        got = src.answer_with_text(source, plan, w, term).groupBy("query_idx").agg(F.count(F.lit(1)).alias("rows"), F.sum(F.octet_length("rec")).alias("returned"))
        q = plan.join(got, "query_idx", "left").select(F.lit(w.form_id).cast("long").alias("form_id"), "query_idx", F.coalesce("rows", F.lit(0)).alias("rows"), F.coalesce("returned", F.lit(0)).cast("long").alias("returned"))
        total = q.groupBy("form_id").agg(F.sum("rows").alias("rows_returned"), F.sum("returned").alias("bytes"))
        one = analysis.needs_text_values(q, w.batch).join(total, "form_id").select(F.lit(term).alias("term"), "needs_text", "rows_returned", "bytes")
        out = one if out is None else out.unionByName(one)
    return out


# -- analysis -----------------------------------------------------------------------------------------------------------------

_w8 = f"WITH {trajectory_sql(wl.W8)}, e AS (SELECT * FROM t WHERE cycle <= 2), s AS ({' UNION ALL '.join(f'SELECT {j} AS factor_idx, c{j} AS choice, u FROM e' for j in range(3))}), l AS (SELECT CAST(factor_idx AS INT) AS factor_idx, choice, count(*) AS queries, avg(u) AS mean_yield, avg(u) / (SELECT avg(u) FROM e) AS lift FROM s GROUP BY 1, 2)"
add("productivity_w8", f"{_w8} SELECT factor_idx, choice, queries, round(mean_yield, 4) AS mean_yield, round(lift, 4) AS lift, lift > avg(lift) OVER (PARTITION BY factor_idx) + coalesce(stddev_samp(lift) OVER (PARTITION BY factor_idx), 0) AS productive FROM l")(
    lambda spark, sf_dir: analysis.productivity(run(spark, sf_dir, wl.W8)).select("factor_idx", "choice", "queries", F.round("mean_yield", 4).alias("mean_yield"), F.round("lift", 4).alias("lift"), "productive")
)
_pairs8 = " UNION ALL ".join(f"SELECT CAST({a} AS INT) AS factor_a, c{a} AS choice_a, CAST({b} AS INT) AS factor_b, c{b} AS choice_b, u FROM e" for a in range(3) for b in range(a + 1, 3))
add("pair_productivity_w8", f"{_w8}, pr AS ({_pairs8}), pm AS (SELECT factor_a, choice_a, factor_b, choice_b, count(*) AS queries, avg(u) AS m FROM pr GROUP BY 1, 2, 3, 4) SELECT pm.factor_a, pm.choice_a, pm.factor_b, pm.choice_b, pm.queries, round(m, 4) AS mean_yield, round(m - x.mean_yield - y.mean_yield + (SELECT avg(u) FROM e), 4) AS interaction FROM pm JOIN l x ON x.factor_idx = factor_a AND x.choice = choice_a JOIN l y ON y.factor_idx = factor_b AND y.choice = choice_b")(
    lambda spark, sf_dir: analysis.pair_productivity(run(spark, sf_dir, wl.W8)).select("factor_a", "choice_a", "factor_b", "choice_b", "queries", F.round("mean_yield", 4).alias("mean_yield"), F.round("interaction", 4).alias("interaction"))
)


@add("plan_directed_w8")
def plan_directed_w8(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = crawl.simulate(spark, sf_dir, wl.W8, samples.plan_diagonal_random(spark, wl.W8.sizes, 2 * wl.W8.batch))
    picks = samples.plan_directed(spark, wl.W8.sizes, analysis.productivity(done), done, wl.W8.batch)
    return picks.select("kind", F.round("score", 6).alias("score"), *flat(picks, 3))


def decision_sql(w: wl.Workload) -> str:
    inside = " AND ".join([f"c{j} IS NOT NULL" for j, f in enumerate(w.factors) if not f.blank] or ["true"])
    return f"(WITH {trajectory_sql(w, count=w.batch)} SELECT '{w.name}' AS form, NOT bool_or(is_new) AS complete, (SELECT count(*) FROM src WHERE {inside} AND rec NOT IN (SELECT rec FROM ansd WHERE query_idx = 0)) = 0 AS truly_complete FROM t)"


def decisions(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for w in wl.SUITE:
        one = crawl.decide_default(spark, sf_dir, w).join(crawl.truth(spark, sf_dir, w), "form_id").select(F.lit(w.name).alias("form"), "complete", "truly_complete")
        out = one if out is None else out.unionByName(one)
    return out


_decisions = " UNION ALL ".join(decision_sql(w) for w in wl.SUITE)
add("decisions_w12", _decisions)(decisions)
add("decision_suite_w12", f"SELECT count(*) AS forms, count(*) FILTER (complete) AS complete, count(*) FILTER (complete = truly_complete) AS right_decisions, count(*) FILTER (complete AND NOT truly_complete) AS falsely_complete, count(*) FILTER (NOT complete AND truly_complete) AS too_strict FROM ({_decisions})")(
    lambda spark, sf_dir: analysis.decision_report(decisions(spark, sf_dir))
)

_PHASED = (wl.W2, wl.W3, wl.W4, wl.W8)


def three_phase_sql(w: wl.Workload) -> str:
    return f"""(WITH {trajectory_sql(w)}, d AS (SELECT NOT bool_or(is_new) AS complete, {w.n} * sum(returned) / count(*) AS space_bytes FROM t WHERE query_idx <= {w.batch}),
s AS (SELECT query_idx, CASE WHEN ratio >= 0.8 THEN 'share' ELSE 'exhausted' END AS reason FROM t WHERE {ends(w)} AND (ratio >= 0.8 OR query_idx >= {w.n}) ORDER BY query_idx LIMIT 1),
e AS (SELECT complete, space_bytes, CAST(CASE WHEN complete THEN {min(w.batch, w.n)} ELSE query_idx END AS BIGINT) AS stop_idx, CASE WHEN complete THEN 'default_complete' ELSE reason END AS reason FROM d, s)
SELECT '{w.name}' AS form, complete, round(space_bytes, 3) AS space_bytes, stop_idx, reason, (SELECT o FROM t WHERE query_idx = stop_idx) AS bytes FROM e)"""


@add("three_phase_crawl", " UNION ALL ".join(three_phase_sql(w) for w in _PHASED))
def three_phase_crawl(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Default query, samples, then batches to 80 %: where each form's crawl ends and why."""
    out = None
    for w in _PHASED:
        one = crawl.three_phase(spark, sf_dir, w, StopPolicy(share=0.8)).select(F.lit(w.name).alias("form"), "complete", F.round("space_bytes", 3).alias("space_bytes"), "stop_idx", "reason", "bytes")
        out = one if out is None else out.unionByName(one)
    return out


def _plan_crawl(w: wl.Workload) -> Query:
    return lambda spark, sf_dir: run(spark, sf_dir, w, plan=samples.plan_covering(spark, w.sizes)).select("query_idx", "u", F.round("d", 3).alias("d"), r6("ratio"))


def literal_plan(picks: list[list[int]], batch: int) -> str:
    """A plan as SQL rows."""
    return values_sql(["query_idx", "cycle", *[f"c{j}" for j in range(len(picks[0]))]], [(i + 1, i // batch + 1, *c) for i, c in enumerate(picks)])


for _w in (wl.W2, wl.W8):
    add(f"crawl_stochastic_{_w.name}", on_t(_w, "SELECT query_idx, u, round(d, 3) AS d, round(ratio, 6) AS ratio FROM t", plan=literal_plan(samples.greedy(_w.sizes, _w.n, 7), _w.batch)))(_plan_crawl(_w))


@add("directed_against_undirected_w8")
def directed_against_undirected_w8(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes held after each further cycle: batches chosen by the productivity of choices against the covering plan.

    Both crawls have the same first two cycles; each directed batch is chosen from all answers before it.
    """
    w = wl.W8
    covering = samples.plan_diagonal_random(spark, w.sizes)
    issued = covering.filter(F.col("cycle") <= 2)
    for cycle in range(3, 6):
        done = crawl.simulate(spark, sf_dir, w, issued)
        picks = [r["coords"] for r in samples.plan_directed(spark, w.sizes, analysis.productivity(done, cycle - 1), done, w.batch).collect()]  # one batch
        first = (cycle - 1) * w.batch
        issued = issued.unionByName(spark.createDataFrame([(first + i + 1, cycle, c) for i, c in enumerate(picks)], "query_idx long, cycle int, coords array<int>"))
    held = lambda plan, name: crawl.simulate(spark, sf_dir, w, plan).filter(F.col("cycle") <= 5).groupBy("cycle").agg(F.sum("u").alias(name))
    both = held(issued, "directed").join(held(covering, "covering"), "cycle")
    upto = Window.orderBy("cycle")  # five rows
    return both.select("cycle", F.sum("directed").over(upto).alias("directed_bytes"), F.sum("covering").over(upto).alias("covering_bytes"))


_methods = {"random": _random_w5, "regular": plan_sql(_s5, 7, None), "diagonal": plan_sql(_s5, 7), "stochastic": f"SELECT * FROM ({greedy_sql(_s5, 7)}) WHERE query_idx <= 7"}


@add("compare_plans_w5", " UNION ALL ".join(f"(SELECT '{m}' AS method, CAST(sum(uncovered) AS BIGINT) AS uncovered, max(gap) AS worst_gap, (SELECT count(*) FROM ({wl.W5.rows_sql()}) s JOIN ({p}) q ON s.c0 = q.c0 AND s.c1 = q.c1) AS returned, (SELECT CAST(coalesce(sum(strlen(rec)), 0) AS BIGINT) FROM ({wl.W5.rows_sql()}) s JOIN ({p}) q ON s.c0 = q.c0 AND s.c1 = q.c1) AS returned_bytes FROM ({source_coverage_sql(p, wl.W5)}))" for m, p in _methods.items()))
def compare_plans_w5(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Four plans of seven queries over the customers' form: the choices they leave out or use unevenly, and what the source returns to them."""
    made = {"random": samples.plan_random(spark, _s5, 7, 7), "regular": samples.plan_regular(spark, _s5, 7), "diagonal": samples.plan_diagonal_random(spark, _s5, 7), "stochastic": samples.plan_covering(spark, _s5, 7)}
    plans = None
    for method, plan in made.items():
        one = plan.select(F.lit(method).alias("method"), "coords")
        plans = one if plans is None else plans.unionByName(one)
    cells = analysis.source_cells(src.rows(spark, sf_dir, wl.W5), len(_s5))
    even = analysis.source_coverage(plans, cells).groupBy("method").agg(F.sum("uncovered").alias("uncovered"), F.max("gap").alias("worst_gap"))
    got = F.broadcast(plans).join(cells, "coords").groupBy("method").agg(F.sum("records").alias("returned"), F.sum("bytes").alias("returned_bytes"))
    return even.join(got, "method", "left").fillna(0, ["returned", "returned_bytes"])


_SEEDS = (1, 2, 3)
_scenarios = " UNION ALL ".join(f"(SELECT {s} AS seed, '{r}' AS rule, level, query_idx, cycle FROM (WITH {trajectory_sql(wl.W2, rule=r, plan=plan_sql(wl.W2.sizes, None, s))}, l AS (SELECT unnest([0.8, 0.9])::DOUBLE AS level) SELECT level, min(query_idx) AS query_idx, min(cycle) AS cycle FROM t, l WHERE {ends(wl.W2)} AND ratio >= level - 1e-12 GROUP BY 1))" for s in _SEEDS for r in ("combined", "naive"))


@add("scenario_grid_w18", _scenarios)
def scenario_grid_w18(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One source, many scenarios: seeds x newness rules x levels."""
    out = None
    for seed in _SEEDS:
        q = crawl.simulate(spark, sf_dir, wl.W2, samples.plan_diagonal_random(spark, wl.W2.sizes, None, seed))
        for rule in ("combined", "naive"):
            t = estimate.trajectory(q, wl.W2.n, wl.W2.batch, rule)
            one = stopping.crossings(t, wl.W2.n, wl.W2.batch, (0.8, 0.9)).select(F.lit(seed).alias("seed"), F.lit(rule).alias("rule"), "level", "query_idx", "cycle")
            out = one if out is None else out.unionByName(one)
    return out


@add("plan_ablation_w2", " UNION ALL ".join(f"(SELECT '{m}' AS method, round(true_share, 6) AS true_share FROM (WITH {trajectory_sql(wl.W2, plan=p)} SELECT (SELECT o FROM t WHERE query_idx = 92) / (SELECT sum(u) FROM t) AS true_share))" for m, p in (("regular", plan_sql(wl.W2.sizes, None, None)), ("diagonal", plan_sql(wl.W2.sizes)), ("stochastic", literal_plan(samples.greedy(wl.W2.sizes, wl.W2.n, 7), wl.W2.batch)))))
def plan_ablation_w2(spark: SparkSession, sf_dir: str) -> DataFrame:
    """True share of the bytes after half of the queries, per plan."""
    out = None
    for method, plan in (("regular", samples.plan_regular(spark, wl.W2.sizes)), ("diagonal", samples.plan_diagonal_random(spark, wl.W2.sizes)), ("stochastic", samples.plan_covering(spark, wl.W2.sizes))):
        t = estimate.accuracy(run(spark, sf_dir, wl.W2, plan=plan)).filter("query_idx = 92").select(F.lit(method).alias("method"), r6("true_share"))
        out = t if out is None else out.unionByName(t)
    return out


@add("sites_w17", " UNION ALL ".join(f"(SELECT '{w.name}' AS form, query_idx, cycle, round(ratio, 6) AS ratio FROM ({on_t(w, 'SELECT * FROM t')}) WHERE {ends(w)})" for w in (wl.W1, wl.W2, wl.W3, wl.W5, wl.W8)))
def sites_w17(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Several sites at once: one trajectory table, windows partitioned by form."""
    out = None
    for w in (wl.W1, wl.W2, wl.W3, wl.W5, wl.W8):
        t = stopping.checkpoints(run(spark, sf_dir, w), w.n, w.batch).select(F.lit(w.name).alias("form"), "query_idx", "cycle", r6("ratio"))
        out = t if out is None else out.unionByName(t)
    return out


from formharvest import relational as _relational  # noqa: E402

_relational.register_all(add)
for _name, (_query, _sql) in streams.registered().items():
    add(_name, _sql)(_query)
