"""Public domains over the given tables. Every expression is valid in Spark and DuckDB unless it has a DuckDB form."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from ..operators.domain import Attribute, Domain
from ..sources.tables import TABLES, load

SEGMENTS = ["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"]
EVENT_TYPES = ["click", "error", "purchase", "signup", "view"]
PART_TYPES = ["ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD"]

STATUS = Attribute.listed("status", "o_orderstatus", ["F", "O", "P"])
PRIORITY = Attribute.number("priority", "CAST(substr(o_orderpriority, 1, 1) AS INT) - 1", 5, first=1)
FLAG = Attribute.listed("flag", "l_returnflag", ["A", "N", "R"])
LINESTATUS = Attribute.listed("linestatus", "l_linestatus", ["F", "O"])
SEGMENT = Attribute.listed("segment", "c_mktsegment", SEGMENTS)
REGION = Attribute.number("region", "n_regionkey", 5)
NATION = Attribute.number("nation_in_region", "CAST(floor(n_nationkey / 5.0) AS INT)", 5)
PART_TYPE = Attribute.listed("type", "p_type", PART_TYPES)
BRAND = Attribute.number("brand", "CAST(substr(p_brand, 7) AS INT) - 1", 25, first=1)


@dataclass(frozen=True)
class Fixture:
    """A domain over some tables: `source` is a FROM clause for both engines."""

    name: str
    source: str
    domain: Domain
    where: str = ""

    def sql(self, select: str) -> str:
        return f"SELECT {select} FROM {self.source}" + (f" WHERE {self.where}" if self.where else "")

    def rows(self, spark: SparkSession, folder: str, select: str = "*") -> DataFrame:
        """The joined rows. Tables are passed to the statement as frames: nothing stays in the catalog."""
        text, frames = f" {self.sql(select)} ", {}
        for name in TABLES:
            if f" {name} " in text.replace(",", " "):
                frames[name] = load(spark, folder, name)
                text = text.replace(f" {name} ", f" {{{name}}} {name} ", 1)
        return spark.sql(text, **frames)


F1 = Fixture("orders", "orders", Domain([STATUS, PRIORITY]))
F2 = Fixture("lineitem", "lineitem", Domain([FLAG, LINESTATUS]))
F3 = Fixture(
    "flags",
    "lineitem",
    Domain([
        Attribute.flag("returned", "l_returnflag = 'R'"), Attribute.flag("open", "l_linestatus = 'O'"), Attribute.flag("many", "l_quantity > 25"), Attribute.flag("discounted", "l_discount > 0.05"),
        Attribute.flag("taxed", "l_tax > 0.04"), Attribute.flag("late", "l_shipdate >= DATE '1998-07-01'"), Attribute.flag("dear", "l_extendedprice > 30000"), Attribute.flag("high", "l_linenumber > 3"),
    ]),
)
F4 = Fixture("customers", "customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey", Domain([SEGMENT, REGION, NATION, Attribute.flag("indebted", "c_acctbal < 0")]))
F5 = Fixture("events", "events", Domain([Attribute.listed("type", "event_type", EVENT_TYPES), Attribute.number("hour", "hour(ts)", 24)]))
F6 = Fixture(
    "star",
    "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey JOIN part ON l_partkey = p_partkey",
    Domain([REGION, SEGMENT, STATUS, PRIORITY, FLAG, LINESTATUS, PART_TYPE, BRAND]),
)
F7 = Fixture("quality", "documents JOIN labels ON documents.doc_id = labels.doc_id", Domain([Attribute.listed("lang", "lang", ["de", "en", "es", "fr"]), Attribute.number("quality", "quality", 2), Attribute.number("toxic", "toxic", 2)]))
F8 = Fixture("turns", "conversations", Domain([Attribute.listed("role", "role", ["assistant", "system", "user"]), Attribute.number("turn", "CAST(turn AS INT)", 8)]))
F10 = Fixture("parts", "part", Domain([PART_TYPE, BRAND, Attribute.flag("large", "p_size > 25")]))
F11 = Fixture(
    "pages",
    "pages",
    Domain([Attribute.listed("scheme", "split_part(url, ':', 1)", ["http", "https"]), Attribute.listed("lang", "split_part(url, '/', 4)", ["de", "en", "es", "fr"]), Attribute.bucket("size", "length(html)", [1000, 2000, 4000, 8000])]),
)
F12 = Fixture("suppliers", "supplier JOIN nation ON s_nationkey = n_nationkey", Domain([Attribute.flag("indebted", "s_acctbal < 0"), REGION]))
ALL = {f.name: f for f in (F1, F2, F3, F4, F5, F6, F7, F8, F10, F11, F12)}


def sign_domain(n: int) -> Domain:
    """The signs of the first n components of an embedding, as one attribute per bit."""
    return Domain([Attribute.flag(f"c{i}", f"element_at(embedding, {i + 1}) > 0", f"embedding[{i + 1}] > 0") for i in range(n)])
