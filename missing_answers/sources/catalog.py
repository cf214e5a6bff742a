"""Relations, their attributes and the foreign-key graph."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.metrics import register_owners
from ..plans.model import JoinPred

#: Attributes computed from stored ones: name to (Spark SQL, DuckDB SQL).
DERIVED = {
    "orders": {
        "o_year": ("year(o_orderdate)", "year(o_orderdate)"),
        "o_month": ("month(o_orderdate)", "month(o_orderdate)"),
        "o_day": ("dayofmonth(o_orderdate)", "dayofmonth(o_orderdate)"),
    },
    "lineitem": {"l_year": ("year(l_shipdate)", "year(l_shipdate)")},
    "events": {
        "ev_day": ("dayofmonth(ts)", "dayofmonth(ts)"),
        "ev_hour": ("hour(ts)", "hour(ts)"),
        "k": ("cast(get_json_object(props, '$.k') as int)", "CAST(json_extract_string(props, '$.k') AS INT)"),
    },
}
EDGES = (
    ("nation", "n_regionkey", "region", "r_regionkey"),
    ("customer", "c_nationkey", "nation", "n_nationkey"),
    ("supplier", "s_nationkey", "nation", "n_nationkey"),
    ("orders", "o_custkey", "customer", "c_custkey"),
    ("lineitem", "l_orderkey", "orders", "o_orderkey"),
    ("lineitem", "l_partkey", "part", "p_partkey"),
    ("lineitem", "l_suppkey", "supplier", "s_suppkey"),
    ("events", "user_id", "customer", "c_custkey"),
)
SHARED_DOMAIN = (("customer", "c_nationkey", "supplier", "s_nationkey"),)
KEYS = frozenset(
    "r_regionkey n_nationkey n_regionkey c_custkey c_nationkey s_suppkey s_nationkey p_partkey o_orderkey o_custkey"
    " l_orderkey l_partkey l_suppkey l_linenumber event_id user_id doc_id".split()
)
TABLES = "region nation customer supplier part orders lineitem events".split()


@dataclass
class Catalog:
    """Tables as DataFrames with attribute names that are unique over the catalog."""

    tables: dict[str, DataFrame]
    edges: tuple[tuple[str, str, str, str], ...] = EDGES
    keys: frozenset[str] = KEYS
    owner: dict[str, str] = field(default_factory=dict)

    def __post_init__(self):
        for name, df in self.tables.items():
            for c in df.columns:
                if self.owner.setdefault(c, name) != name:
                    raise ValueError(f"attribute {c} is in {self.owner[c]} and {name}")
        register_owners(self.owner)

    def spark(self) -> SparkSession:
        return next(iter(self.tables.values())).sparkSession

    def attributes(self, relations) -> list[str]:
        return [c for r in relations for c in self.tables[r].columns]

    def numeric(self, relations) -> list[str]:
        kinds = ("int", "bigint", "smallint", "tinyint", "float", "double")
        return [c for r in relations for c, k in self.tables[r].dtypes if k in kinds or k.startswith("decimal")]

    def joins_between(self, a: str, b: str) -> list[JoinPred]:
        found = [JoinPred(x, "=", y) for r, x, s, y in self.edges if {r, s} == {a, b}]
        return found

    def neighbours(self, relation: str) -> set[str]:
        return {s if r == relation else r for r, _, s, _ in self.edges if relation in (r, s)}


def load(spark: SparkSession, sf_dir: str, names: list[str] | tuple[str, ...] = tuple(TABLES), shared_domain: bool = False) -> Catalog:
    """The given tables (Parquet) with derived attributes; only columns that a plan uses are read."""
    tables = {}
    for name in names:
        df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
        if name == "labels":
            df = df.withColumnRenamed("doc_id", "lab_doc_id")
        tables[name] = df.withColumns({c: F.expr(e[0]) for c, e in DERIVED.get(name, {}).items()})
    edges = EDGES + (SHARED_DOMAIN if shared_domain else ())
    if "labels" in names:
        edges += (("labels", "lab_doc_id", "documents", "doc_id"),)
    return Catalog(tables, tuple(e for e in edges if e[0] in names and e[2] in names), KEYS | {"lab_doc_id"})


def read_table(spark: SparkSession, path: str, fmt: str = "parquet", schema: str | None = None) -> DataFrame:
    """A caller's own table: parquet, orc, json or csv; text formats need a schema, nothing is inferred from text."""
    reader = spark.read.format(fmt)
    if fmt in ("csv", "json"):
        if schema is None:
            raise ValueError("a schema is required for text formats")
        reader = reader.schema(schema).option("header", "true")
    elif schema is not None:
        reader = reader.schema(schema)
    return reader.load(path)


def write_explanations(df: DataFrame, path: str, fmt: str = "parquet", partition_by: str | None = "stage") -> None:
    """Explanations as files, partitioned by the stage that found them."""
    writer = df.write.mode("overwrite").format(fmt)
    (writer.partitionBy(partition_by) if partition_by else writer).save(path)
