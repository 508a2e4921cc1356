"""The given tables as stars: pairs and stars of entity and attribute tables.

Expressions are SQL that Spark and DuckDB both read; scaling constants are fixed, so that
checks in SQL can repeat them.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from starfit.plans.schema import AttributeSpec, EntitySpec, Star


def one_hot(column: str, levels: list, prefix: str) -> dict[str, str]:
    quote = lambda v: f"'{v}'" if isinstance(v, str) else str(v)
    return {f"{prefix}{k}": f"CASE WHEN {column} = {quote(v)} THEN 1e0 ELSE 0e0 END" for k, v in enumerate(levels)}


#: The categories of the given tables.
TYPES = ["ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD"]
BRANDS = [f"Brand#{k}" for k in range(1, 26)]
SEGMENTS = ["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"]
PRIORITIES = ["1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW"]
STATUSES = ["F", "O", "P"]
EVENTS = ["click", "error", "purchase", "signup", "view"]
LANGS = ["de", "en", "es", "fr"]


@dataclass(frozen=True)
class Side:
    table: str
    features: dict[str, str]


@dataclass(frozen=True)
class Entity(Side):
    #: A score that labels are planted from; classes are its sign, regression targets itself.
    planted: str = ""


NOISE = "(({}) % 1000) / 1e3 - 5e-1"
ENTITIES = {
    "lineitem": Entity(
        "lineitem",
        {"one": "1e0", "qty": "l_quantity / 50e0", "price": "l_extendedprice / 105000e0", "disc": "l_discount * 10e0", "tax": "l_tax * 12.5e0"},
        "1.5e0 * l_quantity / 50e0 - 2e0 * l_discount * 10e0 + 8e-1 * l_extendedprice / 105000e0 + 6e-1 * (" + NOISE.format("l_orderkey * 7919 + l_linenumber * 104729 + l_partkey * 31 + l_suppkey * 17") + ") - 3e-1",
    ),
    "orders": Entity("orders", {"one": "1e0", "total": "o_totalprice / 500000e0"}, "2e0 * o_totalprice / 500000e0 + 6e-1 * (" + NOISE.format("o_orderkey * 7919 + o_custkey * 31") + ") - 1e0"),
    "events": Entity("events", {"one": "1e0", "val": "value / 500e0", **one_hot("event_type", EVENTS[1:], "et")}, "4e0 * value / 500e0 + 6e-1 * (" + NOISE.format("event_id * 7919 + user_id * 31") + ") - 3e-1"),
    "customer": Entity("customer", {"one": "1e0", "bal": "c_acctbal / 10000e0", **one_hot("c_mktsegment", SEGMENTS[1:], "cs")}, "c_acctbal / 10000e0 + 6e-1 * (" + NOISE.format("c_custkey * 7919") + ") - 5e-1"),
    "labels": Entity("labels", {"one": "1e0"}, "CASE WHEN toxic = 1 THEN 1e0 ELSE -1e0 END"),
}


@dataclass(frozen=True)
class Attribute(Side):
    key: str = ""


ATTRIBUTES = {
    "part": Attribute("part", {"p_size_s": "p_size / 50e0", "p_retail_s": "(p_retailprice - 900e0) / 100e0", **one_hot("p_type", TYPES, "pt"), **one_hot("p_brand", BRANDS, "pb")}, "p_partkey"),
    "supplier": Attribute("supplier", {"s_bal": "s_acctbal / 10000e0", **one_hot("s_nationkey", list(range(25)), "sn")}, "s_suppkey"),
    "orders": Attribute("orders", {"o_total": "o_totalprice / 500000e0", **one_hot("o_orderstatus", STATUSES, "os"), **one_hot("o_orderpriority", PRIORITIES, "op")}, "o_orderkey"),
    "customer": Attribute("customer", {"c_bal": "c_acctbal / 10000e0", **one_hot("c_mktsegment", SEGMENTS, "cm"), **one_hot("c_nationkey", list(range(25)), "cn")}, "c_custkey"),
    "nation": Attribute("nation", one_hot("n_regionkey", list(range(5)), "nr"), "n_nationkey"),
    "documents": Attribute("documents", {"d_len": "ln(1e0 + n_chars) / 12e0", **one_hot("lang", LANGS, "dl")}, "doc_id"),
    "embeddings": Attribute("embeddings", {f"e{k}": f"CAST(embedding[{k}] AS DOUBLE)" for k in range(64)}, "vec_id"),
}

#: Pair or star -> entity, and for each attribute table the entity's reference to it.
STARS: dict[str, tuple[str, tuple[tuple[str, str], ...]]] = {
    "li_part": ("lineitem", (("part", "l_partkey"),)),
    "li_supp": ("lineitem", (("supplier", "l_suppkey"),)),
    "li_ord": ("lineitem", (("orders", "l_orderkey"),)),
    "ord_cust": ("orders", (("customer", "o_custkey"),)),
    "ev_cust": ("events", (("customer", "user_id"),)),
    "cust_nation": ("customer", (("nation", "CAST(c_nationkey AS BIGINT)"),)),
    "li_emb": ("lineitem", (("embeddings", "l_partkey % 500"),)),
    "lab_doc": ("labels", (("documents", "doc_id"),)),
    "lab_emb": ("labels", (("embeddings", "doc_id"),)),
    "star3": ("lineitem", (("part", "l_partkey"), ("supplier", "l_suppkey"), ("orders", "l_orderkey"))),
    "star5": ("lineitem", (("part", "l_partkey"), ("supplier", "l_suppkey"), ("orders", "l_orderkey"), ("embeddings", "l_partkey % 500"), ("nation", "l_suppkey % 25"))),
}


def label_sql(entity: Entity, loss: str) -> str:
    if loss in ("squared", "huber"):
        return f"({entity.planted})"
    if loss == "poisson":
        return f"(CASE WHEN ({entity.planted}) > 1e0 THEN 2e0 WHEN ({entity.planted}) > 0 THEN 1e0 ELSE 0e0 END)"
    return f"(CASE WHEN ({entity.planted}) > 0 THEN 1e0 ELSE -1e0 END)"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def star(spark: SparkSession, sf_dir: str, name: str, loss: str = "logistic", dangling: str = "drop", where: str | None = None) -> Star:
    """A pair or star with features encoded and labels planted. `where` filters the entity, at its scan."""
    kind, links = STARS[name]
    entity = ENTITIES[kind]
    s = table(spark, sf_dir, entity.table)
    if where:
        s = s.where(where)
    s = s.select(F.expr(label_sql(entity, loss)).alias("y"), *[F.expr(fk).cast("long").alias(f"fk_{a}") for a, fk in links], *[F.expr(x).cast("double").alias(f) for f, x in entity.features.items()])
    attributes = []
    for a, _ in links:
        spec = ATTRIBUTES[a]
        r = table(spark, sf_dir, spec.table).select(F.col(spec.key).cast("long").alias("key"), *[F.expr(x).cast("double").alias(f) for f, x in spec.features.items()])
        attributes.append(AttributeSpec(a, r, "key", f"fk_{a}", tuple(spec.features)))
    return Star(EntitySpec(s, "y", tuple(entity.features)), tuple(attributes), dangling)


def names(name: str) -> list[str]:
    kind, links = STARS[name]
    return [*ENTITIES[kind].features, *(f for a, _ in links for f in ATTRIBUTES[a].features)]


def weights(n: int) -> list[float]:
    """Fixed weights other than zero."""
    return [((k * 37) % 19 - 9) / 20 for k in range(n)]
