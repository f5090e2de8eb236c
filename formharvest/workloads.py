"""Web sources over the given tables: for every form its factors, the text of a record and the default answer.

Expressions are written in the SQL that Spark and DuckDB share, so that the oracles describe the same
source. Choices are numbered from 0; in a factor with ``blank`` choice 0 means "any".
"""

from __future__ import annotations

from dataclasses import dataclass, field

#: Option lists of the forms.
TYPES = ("ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD")
SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")
LANGS = ("de", "en", "es", "fr")
ROLES = ("assistant", "system", "user")


def position(column: str, values: tuple[str, ...], first: int = 0) -> str:
    return f"CASE {column} " + " ".join(f"WHEN '{v}' THEN {i + first}" for i, v in enumerate(values)) + " END"


@dataclass(frozen=True)
class Factor:
    name: str
    size: int
    column: str  # SQL: the row's choice, null outside the form's options
    blank: bool = False


@dataclass(frozen=True)
class Workload:
    name: str
    form_id: int
    source: str  # SQL after FROM
    factors: tuple[Factor, ...]
    record: tuple[str, ...]  # SQL columns of the record text
    key: str  # SQL order of the records
    where: str = "true"
    default: str = "none"  # none, all, restricted, capped
    cap: int = 100
    tables: tuple[str, ...] = field(default=())

    @property
    def sizes(self) -> list[int]:
        return [f.size for f in self.factors]

    @property
    def n(self) -> int:
        out = 1
        for f in self.factors:
            out *= f.size
        return out

    @property
    def batch(self) -> int:
        return max(1, *self.sizes, (self.n - 1).bit_length())

    @property
    def text(self) -> str:
        return "concat_ws('|', " + ", ".join(self.record) + ")"

    def rows_sql(self) -> str:
        """SELECT of c0.., rec, ord for the rows of the source."""
        columns = ", ".join(f"CAST({f.column} AS INT) AS c{j}" for j, f in enumerate(self.factors))
        return f"SELECT {columns}, {self.text} AS rec, {self.key} AS ord FROM {self.source} WHERE {self.where}"


def cents(column: str) -> str:
    return f"CAST(CAST(floor({column} * 100) AS BIGINT) AS STRING)"


def text(column: str) -> str:
    return f"CAST({column} AS STRING)"


_EVENT = (text("event_id"), text("CAST(ts AS DATE)"), text("hour(ts)"), text("minute(ts)"), text("second(ts)"), "event_type", cents("value"))
_SLOTS = (
    Factor("day", 23, "CASE WHEN day(ts) BETWEEN 1 AND 23 THEN day(ts) - 1 END"),
    Factor("slot", 8, "CAST(floor(hour(ts) / 3.0) AS INT)"),
)
_PART = (
    Factor("brand", 26, "CAST(substr(p_brand, 7) AS INT)", blank=True),
    Factor("type", 7, position("p_type", TYPES, 1), blank=True),
)
_PART_RECORD = (text("p_partkey"), "p_name", "p_type", cents("p_retailprice"))
_CUSTOMER_RECORD = (text("c_custkey"), "c_name", cents("c_acctbal"))
_ORDERS = "orders JOIN customer ON o_custkey = c_custkey"
_ORDER_RECORD = (text("o_orderkey"), text("CAST(o_orderdate AS DATE)"), cents("o_totalprice"))

#: Sparse: all labelled documents by length (59 steps of 100 characters) and shelf (36).
W1 = Workload(
    "w1", 1, "labels l JOIN documents d ON l.doc_id = d.doc_id",
    (
        Factor("length", 59, "CASE WHEN n_chars < 5900 THEN CAST(floor(n_chars / 100.0) AS INT) END"),
        Factor("shelf", 36, "d.doc_id % 36"),
    ),
    (text("d.doc_id"), text("n_chars"), "source", "lang"), "d.doc_id", tables=("labels", "documents"),
)
#: Dense: all suppliers by balance (23 steps) and area (8 groups of nations).
W2 = Workload(
    "w2", 2, "supplier",
    (
        Factor("balance", 23, "CAST(least(22, greatest(0, floor((s_acctbal + 1000) / 500.0))) AS INT)"),
        Factor("area", 8, "CAST(floor(s_nationkey / 3.125) AS INT)"),
    ),
    (text("s_suppkey"), "s_name", cents("s_acctbal")), "s_suppkey", tables=("supplier",),
)
W2B = Workload("w2b", 3, "events", _SLOTS, _EVENT, "event_id", tables=("events",))
W3 = Workload("w3", 4, "part", _PART, _PART_RECORD, "p_partkey", default="all", tables=("part",))
W4 = Workload("w4", 5, "part", _PART, _PART_RECORD, "p_partkey", default="capped", tables=("part",))
W4R = Workload("w4r", 6, "part", _PART, _PART_RECORD, "p_partkey", default="restricted", tables=("part",))
W5 = Workload(
    "w5", 7, "customer",
    (Factor("nation", 7, "CASE WHEN c_nationkey < 7 THEN c_nationkey END"), Factor("segment", 4, position("c_mktsegment", SEGMENTS[:4]))),
    _CUSTOMER_RECORD, "c_custkey", default="restricted", tables=("customer",),
)
W7 = Workload(
    "w7", 8, "documents",
    (Factor("source", 21, position("source", tuple(f"src{i}" for i in range(20)), 1), blank=True), Factor("lang", 5, position("lang", LANGS, 1), blank=True)),
    (text("doc_id"), text("n_chars")), "doc_id", default="all", tables=("documents",),
)
W8 = Workload(
    "w8", 9, "documents d LEFT JOIN labels l ON d.doc_id = l.doc_id",
    (Factor("source", 20, position("source", tuple(f"src{i}" for i in range(20)))), Factor("lang", 4, position("lang", LANGS)), Factor("quality", 3, "coalesce(quality, 2)")),
    (text("d.doc_id"), text("n_chars"), "md5(text)"), "d.doc_id", default="restricted", tables=("documents", "labels"),
)
W_CUSTOMER = Workload(
    "customer", 10, "customer",
    (Factor("nation", 26, "c_nationkey + 1", blank=True), Factor("segment", 6, position("c_mktsegment", SEGMENTS, 1), blank=True)),
    _CUSTOMER_RECORD, "c_custkey", default="all", tables=("customer",),
)
W_SUPPLIER = Workload("supplier", 11, "supplier", (Factor("nation", 26, "s_nationkey + 1", blank=True),), (text("s_suppkey"), "s_name", cents("s_acctbal")), "s_suppkey", default="all", tables=("supplier",))
_PRIORITY = "CAST(substr(o_orderpriority, 1, 1) AS INT)"
W_ORDERS_ANY = Workload(
    "orders_any", 12, _ORDERS,
    (Factor("nation", 26, "c_nationkey + 1", blank=True), Factor("priority", 6, _PRIORITY, blank=True), Factor("status", 4, position("o_orderstatus", ("F", "O", "P"), 1), blank=True)),
    _ORDER_RECORD, "o_orderkey", default="all", tables=("orders", "customer"),
)
W_TALK = Workload(
    "talk", 13, "conversations",
    (Factor("role", 4, position("role", ROLES, 1), blank=True), Factor("turn", 9, "turn + 1", blank=True)),
    (text("conv_id"), text("turn"), "md5(text)"), "conv_id * 100 + turn", default="all", tables=("conversations",),
)
W_ORDERS = Workload(
    "orders", 14, _ORDERS,
    (Factor("nation", 25, "c_nationkey"), Factor("priority", 5, f"{_PRIORITY} - 1"), Factor("status", 3, position("o_orderstatus", ("F", "O", "P")))),
    _ORDER_RECORD, "o_orderkey", default="restricted", tables=("orders", "customer"),
)

#: The suite: five forms whose default answer is complete, eight whose isn't.
SUITE = (W3, W_CUSTOMER, W_SUPPLIER, W_ORDERS_ANY, W_TALK, W1, W2, W2B, W4, W4R, W5, W8, W_ORDERS)
COMPLETE = frozenset(w.name for w in SUITE[:5])
ALL = (*SUITE, W7)
