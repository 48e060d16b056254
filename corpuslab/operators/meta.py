"""Text-type metadata of documents, put together from the star schema that stands in for an API."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

NONE = "(none)"
#: 19 text types: of one value, and of several.
SINGLE = ("title", "pub_date", "year", "month", "source_org", "org_name", "org_type", "format", "status", "country", "region")
MULTI = ("countries", "themes", "disaster_types", "partners", "subjects", "delivery_flags", "source_regions", "region_combo")


def tidy_value(value: Column) -> Column:
    return F.coalesce(F.nullif(F.trim(F.regexp_replace(value, r"[\x00-\x20]+", " ")), F.lit("")), F.lit(NONE))


def tidy_values(values: Column) -> Column:
    """Sorted, distinct, without nulls; one "(none)" where there is none."""
    clean = F.array_sort(F.array_distinct(F.filter(values, lambda v: v.isNotNull() & (F.trim(v) != ""))))
    return F.when(F.size(clean) > 0, clean).otherwise(F.array(F.lit(NONE)))


def combination(values: Column) -> Column:
    """A multiset as one value: repeats counted, in order, joined by plus signs."""
    sorted_ = F.array_sort(F.filter(values, lambda v: v.isNotNull()))
    parts = F.transform(F.array_distinct(sorted_), lambda v: F.concat(_times(sorted_, v), v))
    return F.when(F.size(sorted_) > 0, F.array_join(parts, " + ")).otherwise(NONE)


def _times(values: Column, v: Column) -> Column:
    n = F.size(F.array_remove(values, v))
    return F.when(F.size(values) - n > 1, F.concat((F.size(values) - n).cast("string"), F.lit(" "))).otherwise("")


def enrich(docs: DataFrame, tables: dict[str, DataFrame]) -> DataFrame:
    """A row a document with SINGLE and MULTI text types. Lists are gathered per order, and only
    for orders that are documents, before they meet the documents; all joins keep the document."""
    nation, region = tables["nation"], tables["region"]
    places = nation.join(F.broadcast(region), nation.n_regionkey == region.r_regionkey, "left").select("n_nationkey", "n_name", "r_name")  # 25 rows
    ids = docs.select(F.col("doc_id").alias("l_orderkey")).distinct()
    lines = tables["lineitem"].select("l_orderkey", "l_suppkey", "l_partkey", "l_returnflag").join(ids, "l_orderkey", "left_semi")
    supplier = tables["supplier"].join(F.broadcast(places), F.col("s_nationkey") == F.col("n_nationkey"), "left").select("s_suppkey", "s_name", "n_name", "r_name")
    lines = lines.join(supplier, lines.l_suppkey == supplier.s_suppkey, "left").join(tables["part"].select("p_partkey", "p_name", "p_type", "p_brand"), F.col("l_partkey") == F.col("p_partkey"), "left")
    lists = lines.groupBy("l_orderkey").agg(F.collect_set("n_name").alias("countries"), F.collect_set("p_type").alias("themes"), F.collect_set("p_brand").alias("disaster_types"), F.collect_set("s_name").alias("partners"), F.collect_set("p_name").alias("subjects"), F.collect_set("l_returnflag").alias("delivery_flags"), F.collect_list("r_name").alias("regions"))
    customer = tables["customer"].join(F.broadcast(places), F.col("c_nationkey") == F.col("n_nationkey"), "left").select("c_custkey", "c_name", "c_mktsegment", F.col("n_name").alias("country"), F.col("r_name").alias("region"))
    orders = tables["orders"].select("o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority", "o_orderstatus").join(ids, F.col("o_orderkey") == F.col("l_orderkey"), "left_semi")
    orders = orders.join(customer, F.col("o_custkey") == F.col("c_custkey"), "left").join(lists, F.col("o_orderkey") == F.col("l_orderkey"), "left")
    joined = docs.join(orders, docs.doc_id == F.col("o_orderkey"), "left")
    return joined.select(
        "doc_id", "lang",
        tidy_value(F.split("text", "\n")[0]).alias("title"),
        F.col("o_orderdate").cast("date").alias("pub_date"), F.year("o_orderdate").alias("year"), tidy_value(F.date_format("o_orderdate", "yyyy-MM")).alias("month"),
        tidy_value(F.col("source")).alias("source_org"), tidy_value(F.col("c_name")).alias("org_name"), tidy_value(F.col("c_mktsegment")).alias("org_type"),
        tidy_value(F.col("o_orderpriority")).alias("format"), tidy_value(F.col("o_orderstatus")).alias("status"), tidy_value(F.col("country")).alias("country"), tidy_value(F.col("region")).alias("region"),
        *[tidy_values(F.coalesce(c, F.array().cast("array<string>"))).alias(c) for c in ("countries", "themes", "disaster_types", "partners", "subjects", "delivery_flags")],
        tidy_values(F.coalesce("regions", F.array().cast("array<string>"))).alias("source_regions"),
        combination(F.coalesce("regions", F.array().cast("array<string>"))).alias("region_combo"),
    )
