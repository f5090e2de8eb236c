"""Forms: parsing, persistence, bounded factors, default assignments and encoding."""

from __future__ import annotations

from collections.abc import Iterator
from html.parser import HTMLParser
from urllib.parse import urljoin

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

CHOICE = T.StructType([T.StructField("value", T.StringType()), T.StructField("label", T.StringType())])
FIELD = T.StructType(
    [
        T.StructField("pos", T.IntegerType()), T.StructField("name", T.StringType()), T.StructField("kind", T.StringType()), T.StructField("label", T.StringType()),
        T.StructField("default", T.StringType()), T.StructField("max_length", T.IntegerType()), T.StructField("choices", T.ArrayType(CHOICE)),
    ]
)
FORM = T.StructType(
    [
        T.StructField("form_id", T.LongType()), T.StructField("page_url", T.StringType()), T.StructField("action_url", T.StringType()), T.StructField("method", T.StringType()),
        T.StructField("n_fields", T.IntegerType()), T.StructField("scripted", T.BooleanType()), T.StructField("required_text", T.BooleanType()), T.StructField("fields", T.ArrayType(FIELD)),
    ]
)
#: Between the values of one choice of a multiple selection list.
JOINT = "\x01"
BOUNDED = ("hidden", "select", "radio", "checkbox", "multiple")


class _Forms(HTMLParser):
    """Collects the forms of a page, tolerant of unclosed and upper-case tags."""

    def __init__(self) -> None:
        super().__init__(convert_charrefs=True)
        self.forms: list[dict] = []
        self.form: dict | None = None
        self.select: dict | None = None
        self.option: dict | None = None
        self.area: dict | None = None
        self.label: list[str] | None = None

    def handle_starttag(self, tag: str, attrs: list[tuple[str, str | None]]) -> None:
        a = {k: v or "" for k, v in attrs}
        if tag == "form":
            self._close()
            self.form = {"action": a.get("action", ""), "method": (a.get("method") or "get").upper(), "scripted": any(k.startswith("on") for k in a), "fields": {}, "required": False}
            return
        if self.form is None:
            return
        if tag == "label":
            self.label = []
        self.form["scripted"] |= tag == "script"
        text = " ".join("".join(self.label or []).split())
        if tag == "input":
            self._input(a, text)
        elif tag == "select" and a.get("name"):
            self._end_option()
            several = "multiple" in a
            self.select = self._field(a["name"], "multiple" if several else "select", "" if several else None, None, text)
        elif tag == "option" and self.select is not None:
            self._end_option()
            self.option = {"value": a.get("value"), "label": "", "selected": "selected" in a}
        elif tag == "textarea" and a.get("name"):
            self.area = self._field(a["name"], "text", "", None, text)
            self.form["required"] |= "required" in a

    def _input(self, a: dict, text: str) -> None:
        kind, name = a.get("type", "text").lower(), a.get("name", "")
        if not name or kind in ("submit", "button", "reset", "image"):
            return
        if kind in ("radio", "checkbox"):
            known = (kind, name) in self.form["fields"]
            field = self._field(name, kind, None, None, text)
            value = a.get("value", "on")
            if kind == "checkbox" and not known:
                field["choices"].append({"value": "", "label": ""})  # absent
                field["default"] = ""
            field["choices"].append({"value": value, "label": text})
            if "checked" in a:
                field["default"] = value
        elif kind == "hidden":
            self._field(name, "hidden", a.get("value", ""), None, text)["choices"] = [{"value": a.get("value", ""), "label": ""}]
        else:
            known = kind in ("text", "search", "password", "number", "email", "url", "tel", "date")
            limit = a.get("maxlength", "")
            self._field(name, "text" if known else "other", a.get("value", ""), int(limit) if limit.isdigit() else None, text)
            self.form["required"] |= "required" in a

    def _field(self, name: str, kind: str, default: str | None, limit: int | None, label: str) -> dict:
        return self.form["fields"].setdefault((kind, name), {"name": name, "kind": kind, "label": label, "default": default, "max_length": limit, "choices": []})

    def _end_option(self) -> None:
        if self.option is not None and self.select is not None:
            label = " ".join(self.option["label"].split())
            value = label if self.option["value"] is None else self.option["value"]
            self.select["choices"].append({"value": value, "label": label})
            if self.option["selected"] and self.select["kind"] == "multiple":
                self.select["default"] = JOINT.join(filter(None, [self.select["default"], value]))
            elif self.option["selected"] and self.select["default"] is None:
                self.select["default"] = value
        self.option = None

    def handle_data(self, data: str) -> None:
        if self.option is not None:
            self.option["label"] += data
        elif self.area is not None:
            self.area["default"] += data
        elif self.label is not None:
            self.label.append(data)

    def handle_endtag(self, tag: str) -> None:
        if tag == "select":
            self._end_option()
            if self.select is not None and self.select["default"] is None and self.select["choices"]:
                self.select["default"] = self.select["choices"][0]["value"]
            self.select = None
        elif tag == "textarea":
            self.area = None
        elif tag == "label":
            self.label = None
        elif tag == "form":
            self._close()

    def _close(self) -> None:
        if self.form is not None:
            self.handle_endtag("select")
            self.forms.append(self.form)
        self.form = self.select = self.option = self.area = self.label = None

    def close(self) -> None:
        super().close()
        self._close()


def parse_form_html(html: str, url: str = "") -> list[dict]:
    """Forms of one page as rows of ``FORM`` (without ids)."""
    parser = _Forms()
    parser.feed(html or "")
    parser.close()
    out = []
    for form in parser.forms:
        fields = [dict(f, pos=i) for i, f in enumerate(form["fields"].values())]
        for f in fields:
            if f["default"] is None:
                f["default"] = ""
        out.append({"page_url": url, "action_url": urljoin(url, form["action"]), "method": form["method"], "n_fields": len(fields), "scripted": form["scripted"], "required_text": form["required"], "fields": fields})
    return out


def has_form(html: Column | str) -> Column:
    return F.lower(html).contains("<form")


def parse_forms(pages: DataFrame, html_col: str = "html", url_col: str = "url", id_col: str = "page_id") -> DataFrame:
    """All forms of the pages that hold one (a native filter before the parser); form_id = page * 1000 + position."""
    source = pages.filter(has_form(html_col)).select(F.col(id_col).cast("long").alias("id"), F.col(url_col).alias("url"), F.col(html_col).alias("html"))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows = [dict(form, form_id=int(i) * 1000 + k) for i, u, h in zip(batch["id"], batch["url"], batch["html"], strict=True) for k, form in enumerate(parse_form_html(h, u or ""))]
            yield pd.DataFrame(rows, columns=[f.name for f in FORM.fields])

    return source.mapInPandas(run, FORM)


def save_forms(forms: DataFrame, path: str) -> None:
    """Keeps parsed forms as readable JSON lines."""
    forms.write.mode("overwrite").json(path)


def load_forms(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(FORM).json(path)


def form_flags(forms: DataFrame) -> DataFrame:
    """(form_id, needs_user, reason): forms outside the method - scripts, password fields (login), required text, no bounded field."""
    login = F.exists("fields", lambda f: F.lower(f["name"]).rlike("passw|login"))
    bounded = F.exists("fields", lambda f: f["kind"].isin(*BOUNDED))
    reason = F.when(F.col("scripted"), "script").when(login, "login").when(F.col("required_text"), "required text").when(~bounded, "no bounded field")
    return forms.select("form_id", reason.isNotNull().alias("needs_user"), reason.alias("reason"))


def bounded_factors(forms: DataFrame, include_hidden: bool = False, subsets: bool = False, keep: tuple[str, ...] = ()) -> DataFrame:
    """(form_id, factor_idx, name, cardinality, choices): fields with enumerated domains; text fields have none.

    A multiple selection list of k values is a factor of its k single values, or with ``subsets`` of all 2^k
    selections, the empty one first (values joined by ``JOINT``). Columns to ``keep`` follow.
    """
    kinds = BOUNDED if include_hidden else BOUNDED[1:]
    own = F.filter("fields", lambda f: f["kind"].isin(*kinds) & (F.size(f["choices"]) > 0))
    rows = forms.select("form_id", *keep, F.posexplode(own).alias("factor_idx", "f"))
    values = F.transform("f.choices", lambda c: c["value"])
    if subsets:
        values = F.when(F.col("f.kind") == "multiple", multi_select(values)).otherwise(values)
    return rows.withColumn("choices", values).select("form_id", "factor_idx", F.col("f.name").alias("name"), F.size("choices").alias("cardinality"), "choices", *keep)


def multi_select(values: Column) -> Column:
    """All 2^k selections of a multiple selection list of k values, for users who ask for them."""
    nothing = F.array(F.lit("")).cast("array<string>")
    joined = lambda seen, v: F.transform(seen, lambda s: F.when(s == "", v).otherwise(F.concat(s, F.lit(JOINT), v)))
    return F.aggregate(values, nothing, lambda seen, v: F.concat(seen, joined(seen, v)))


def default_assignment(fields: Column | str = "fields") -> Column:
    """Map of every field to its default (later fields of one name win nothing: the first is kept)."""
    return F.map_from_entries(F.filter(F.transform(fields, lambda f, i: F.struct(f["name"], f["default"])), lambda e: e["name"].isNotNull()))


def assignment(fields: Column | str, chosen: Column) -> Column:
    """Defaults overridden by a map of chosen values, as an array of (name, value) in document order."""
    return F.transform(fields, lambda f: F.struct(f["name"].alias("name"), F.coalesce(F.element_at(chosen, f["name"]), f["default"]).alias("value"), f["kind"].alias("kind")))


def encode_pairs(pairs: Column) -> Column:
    """name=value pairs, URL-escaped, joined with & in document order.

    An absent checkbox and an empty multiple selection are left out; several selected values are as many pairs.
    """
    sent = F.filter(pairs, lambda p: ~(p["kind"].isin("checkbox", "multiple") & (p["value"] == "")))
    values = lambda p: F.when(p["kind"] == "multiple", F.split(p["value"], JOINT)).otherwise(F.array(F.coalesce(p["value"], F.lit(""))))
    return F.array_join(F.transform(sent, lambda p: F.array_join(F.transform(values(p), lambda v: F.concat(F.url_encode(p["name"]), F.lit("="), F.url_encode(v))), "&")), "&")


def no_choice() -> Column:
    return F.map_from_arrays(F.array().cast("array<string>"), F.array().cast("array<string>"))


def encode_get(forms: DataFrame, chosen: Column | None = None) -> DataFrame:
    """(form_id, url): action URL, question mark, pairs."""
    chosen = no_choice() if chosen is None else chosen
    return forms.select("form_id", F.concat("action_url", F.lit("?"), encode_pairs(assignment("fields", chosen))).alias("url"))


def encode_post(forms: DataFrame, chosen: Column | None = None) -> DataFrame:
    """(form_id, url, body)."""
    chosen = no_choice() if chosen is None else chosen
    return forms.select("form_id", F.col("action_url").alias("url"), encode_pairs(assignment("fields", chosen)).alias("body"))


def decode_query(query: Column | str) -> Column:
    """Query string back to a map."""
    raw = F.str_to_map(query, F.lit("&"), F.lit("="))
    return F.transform_values(F.transform_keys(raw, lambda k, v: F.url_decode(k)), lambda k, v: F.url_decode(F.coalesce(v, F.lit(""))))


def with_text_values(forms: DataFrame, values: DataFrame) -> DataFrame:
    """Factors of text fields from supplied values (form_id, name, value): a user's list, or the terms of an ontology.

    Only values within the field's maximum length are taken; they follow the enumerated factors.
    """
    text = forms.select("form_id", F.explode(F.filter("fields", lambda f: f["kind"] == "text")).alias("f"), F.size(F.filter("fields", lambda f: f["kind"].isin(*BOUNDED[1:]))).alias("_base"))
    text = text.select("form_id", "_base", F.col("f.pos").alias("pos"), F.col("f.name").alias("name"), F.col("f.max_length").alias("max_length"))
    # the values may be many (a domain list), the forms' text fields are few: they are the side to broadcast, if one is
    fits = text.join(values, ["form_id", "name"]).filter(F.col("max_length").isNull() | (F.length("value") <= F.col("max_length")))
    grouped = fits.groupBy("form_id", "name", "pos", "_base").agg(F.array_sort(F.collect_set("value")).alias("choices"))
    return grouped.select("form_id", F.lit("text").alias("kind"), "name", F.size("choices").alias("cardinality"), "choices", "pos")
