"""A table as the database behind a query form: answers, default policies, paging, rendering, faults, latency."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from formharvest.tables import register
from formharvest.workloads import Workload

#: Plans up to this many rows are broadcast to the source; larger ones shuffle on the factor columns.
BROADCAST_PLAN = 200_000

#: Fixed text of rendered pages.
NO_MATCH = "No matching entries were found."
MISSING_FIELD = "Please fill in the required field."
FOOTER = "End of listing."
REFINE = '<p><form action="?"><input type="text" name="within"></form>'


def rows(spark: SparkSession, sf_dir: str, w: Workload) -> DataFrame:
    """Rows of the source: c0.. (null outside the form's options), rec, ord. Only the named columns are scanned."""
    register(spark, sf_dir, w.tables)
    return spark.sql(w.rows_sql())


def _columns(w: Workload) -> list[str]:
    return [f"c{j}" for j in range(len(w.factors))]


def keyed(source: DataFrame, w: Workload) -> DataFrame:
    """Rows with every combination of choice-or-any by which a query can reach them.

    A blank choice matches all rows. Exploding the row to its 2^b keys (b factors with a blank) makes the
    match an equality, so it stays a hash join instead of a nested loop over an OR condition.
    """
    for j, f in enumerate(w.factors):
        if f.blank:
            source = source.withColumn(f"c{j}", F.explode(F.when(F.col(f"c{j}").isNull(), F.array(F.lit(0))).otherwise(F.array(F.lit(0), F.col(f"c{j}")))))
    return source


def answer(source: DataFrame, plan: DataFrame, w: Workload, small: bool | None = None) -> DataFrame:
    """(query_idx, rec, ord): the rows that satisfy all choices of each planned query."""
    names = _columns(w)
    asked = plan.select("query_idx", *[F.col("coords")[j].alias(n) for j, n in enumerate(names)])
    small = w.n <= BROADCAST_PLAN if small is None else small
    return keyed(source, w).join(F.broadcast(asked) if small else asked, names).select("query_idx", "rec", "ord")


def answer_with_text(source: DataFrame, plan: DataFrame, w: Workload, term: str) -> DataFrame:
    """The answers of a form with a required text field: records that hold the text; nothing while it is empty."""
    return answer(source.filter(F.col("rec").contains(term)) if term else source.limit(0), plan, w)


def refusal_pages(plan: DataFrame, w: Workload) -> DataFrame:
    """(query_idx, page_no, n_pages, html): what such a source sends to every query whose text is empty."""
    html = F.lit(f"<!DOCTYPE html><html><head><title>{w.name}</title></head><body><p>{MISSING_FIELD}</body></html>")
    return plan.select("query_idx", F.lit(1).alias("page_no"), F.lit(1).alias("n_pages"), html.alias("html"))


def default_answer(source: DataFrame, w: Workload) -> DataFrame:
    """The answer of the default query (query_idx 0) under the source's policy.

    all: every row; restricted: the first option of each factor (a blank one is passed over); capped: the
    first ``cap`` rows by key; none: no row.
    """
    if w.default == "restricted":
        source = source.filter(" AND ".join(f"c{j} = {1 if f.blank else 0}" for j, f in enumerate(w.factors)))
    elif w.default == "capped":
        source = source.orderBy("ord").limit(w.cap)
    elif w.default == "none":
        source = source.filter(F.lit(False))
    return source.select(F.lit(0).cast("long").alias("query_idx"), "rec", "ord")


def capped(answers: DataFrame, cap: int) -> DataFrame:
    """A source that returns at most ``cap`` rows to any query, the first by key."""
    return answers.withColumn("_rn", F.row_number().over(Window.partitionBy("query_idx").orderBy("ord", "rec"))).filter(F.col("_rn") <= cap).drop("_rn")


#: Keys of a source that one window may rank: a range of so many values of ``ord``.
RANGE = 100_000


def paginate(answers: DataFrame, page_size: int = 10, span: int = RANGE) -> DataFrame:
    """Adds page_no (from 1) and rec_no (from 1 within the page).

    An answer may be the whole source, so it is ranked by ranges of ``ord`` (a whole number): within each, and
    behind the rows of the ranges before it, whose counts are few. Rows of one ``ord`` in one answer meet in a task.
    """
    ranged = answers.withColumn("_at", F.floor(F.col("ord") / span))
    counts = ranged.groupBy("query_idx", "_at").agg(F.count(F.lit(1)).alias("_n"))
    earlier = Window.partitionBy("query_idx").orderBy("_at").rowsBetween(Window.unboundedPreceding, -1)
    counts = counts.select("query_idx", "_at", F.coalesce(F.sum("_n").over(earlier), F.lit(0)).alias("_before"))
    place = F.row_number().over(Window.partitionBy("query_idx", "_at").orderBy("ord", "rec")) - 1
    placed = ranged.withColumn("_in", place).join(counts, ["query_idx", "_at"]).withColumn("_p", F.col("_in") + F.col("_before"))
    return placed.select("query_idx", "rec", "ord", (F.floor(F.col("_p") / page_size) + 1).cast("int").alias("page_no"), (F.col("_p") % page_size + 1).cast("int").alias("rec_no"))


def hashed(*parts: Column) -> Column:
    """First eight hexadecimal digits of md5 of the parts joined with ':', as a number."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", *[p.cast("string") for p in parts])), 1, 8), 16, 10).cast("long")


def latency_ms(form_id: int, query_idx: Column, page_no: Column) -> Column:
    """2 to 25 seconds a request, fixed by form, query and page."""
    return F.lit(2000) + hashed(F.lit(form_id), query_idx, page_no) % 23001


def faulty_status(form_id: int, query_idx: Column, timeout_ms: int = 60_000) -> tuple[Column, Column]:
    """(HTTP status, elapsed ms) of a fault schedule: a server error for one query in 97, a hang for one in 89."""
    h = hashed(F.lit(form_id), query_idx)
    status = F.when(h % 97 == 0, 500).otherwise(200)
    elapsed = F.when(h % 89 == 0, F.lit(timeout_ms + 30_000).cast("long")).otherwise(latency_ms(form_id, query_idx, F.lit(1)))
    return status, elapsed


def _record(layout: str) -> tuple[str, str]:
    return {"tr": ("<tr><td>", "</td></tr>"), "p": ("<p>", ""), "hr": ("", "<hr>")}[layout]


def render_pages(paged: DataFrame, plan: DataFrame, w: Workload, layout: str = "tr", ads: bool = False, refine: bool = False) -> DataFrame:
    """(query_idx, page_no, n_pages, html) of every page of every planned query, empty answers included.

    Only the records of one page (at most its size) are gathered into a row. ``ads`` puts a line that changes
    with query and page before the listing, ``refine`` a form for a narrower search on answers of several pages.
    """
    before, after = _record(layout)
    body = paged.groupBy("query_idx", "page_no").agg(F.sort_array(F.collect_list(F.struct("rec_no", "rec"))).alias("_r"))
    body = body.join(paged.groupBy("query_idx").agg(F.max("page_no").alias("_last")), "query_idx")  # partly aggregated before the shuffle
    pages = plan.select("query_idx").join(body, "query_idx", "left").withColumns({"page_no": F.coalesce("page_no", F.lit(1)), "n_pages": F.coalesce("_last", F.lit(1))})
    listing = F.array_join(F.transform("_r", lambda r: F.concat(F.lit(before), r["rec"], F.lit(after))), "")
    opened, closed = ("<table>", "</table>") if layout == "tr" else ("", "")
    advert = F.concat(F.lit("<p>Offer "), F.substring(F.md5(F.concat_ws(":", F.col("query_idx").cast("string"), F.col("page_no").cast("string"))), 1, 12), F.lit("<p>")) if ads else F.lit("")
    following = F.when(F.col("page_no") < F.col("n_pages"), F.concat(F.lit('<a href="?q='), F.col("query_idx").cast("string"), F.lit("&page="), (F.col("page_no") + 1).cast("string"), F.lit('">Next</a>'))).otherwise("")
    html = F.concat(
        F.lit(f"<!DOCTYPE html><html><head><title>{w.name}</title></head><body><p>Listing of {w.name}<p>"),
        advert,
        F.when(F.col("_r").isNull(), F.lit(f"<p>{NO_MATCH}<p>")).otherwise(F.concat(F.lit(opened), F.coalesce(listing, F.lit("")), F.lit(closed))),
        following,
        F.when(F.col("n_pages") > 1, F.lit(REFINE)).otherwise("") if refine else F.lit(""),
        F.lit(f"<p>{FOOTER}</body></html>"),
    )
    return pages.select("query_idx", "page_no", "n_pages", html.alias("html"))
