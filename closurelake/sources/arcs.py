"""Arcs from tables of other shapes."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def arcs_from(df: DataFrame, src: str, dst: str, val: str | None = None) -> DataFrame:
    """Two columns as arcs: nulls dropped, duplicates removed, the least value kept."""
    kept = df.select(F.col(src).alias("src"), F.col(dst).alias("dst"), *([F.col(val).alias("val")] if val else [])).dropna(subset=["src", "dst"])
    return kept.groupBy("src", "dst").agg(F.min("val").alias("val")) if val else kept.distinct()


def arcs_from_sequence(df: DataFrame, key: str, order: list[str], node: str) -> DataFrame:
    """Each row to the next one of its key."""
    w = Window.partitionBy(key).orderBy(*order)
    return df.select(F.col(node).alias("src"), F.lead(node).over(w).alias("dst")).where("dst is not null")


def arcs_from_parent(df: DataFrame, child: str, parent: str, inverted: bool = False) -> DataFrame:
    a, b = (child, parent) if inverted else (parent, child)
    return df.select(F.col(a).alias("src"), F.col(b).alias("dst")).dropna()


def arcs_from_hierarchy(levels: list[tuple[DataFrame, str, str, str, str]]) -> DataFrame:
    """Foreign keys of several tables: (table, parent column, parent tag, child column, child tag)."""
    parts = [df.select(F.concat(F.lit(pt), F.col(p).cast("string")).alias("src"), F.concat(F.lit(ct), F.col(c).cast("string")).alias("dst")) for df, p, pt, c, ct in levels]
    return reduce(DataFrame.unionByName, parts).dropna().distinct()


def arcs_from_array(df: DataFrame, node: str, others: str) -> DataFrame:
    return df.select(F.col(node).alias("src"), F.explode(others).alias("dst")).dropna().distinct()


def arcs_from_links(df: DataFrame, page: str, html: str) -> DataFrame:
    """Page to the target of each link in its markup."""
    links = F.regexp_extract_all(F.col(html), F.lit('href="([^"]*)"'), 1)
    return df.select(F.col(page).alias("src"), F.explode(links).alias("dst")).distinct()


def arcs_from_json(df: DataFrame, node: str, column: str, path: str, to: str = "bigint") -> DataFrame:
    return df.select(F.col(node).alias("src"), F.get_json_object(column, path).cast(to).alias("dst")).dropna().distinct()


def arcs_from_composite(df: DataFrame, src: list[str], dst: list[str]) -> DataFrame:
    """Keys of several columns as one orderable struct each; number them with ``densify``."""

    def key(columns: list[str]) -> Column:
        return F.struct(*(F.col(c).alias(f"k{i}") for i, c in enumerate(columns)))

    return df.select(key(src).alias("src"), key(dst).alias("dst")).distinct()


def load_any(spark: SparkSession, path: str, format: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """csv, json, orc, text, jdbc or parquet with an explicit schema."""
    reader = spark.read.format(format).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def save_closure(pairs: DataFrame, path: str, mode: str = "overwrite", buckets: int = 64) -> None:
    """Pairs by ranges of their source: few files a bucket of sources, sorted for skipping."""
    rows = pairs.withColumn("src_bucket", F.pmod(F.xxhash64("src"), F.lit(buckets)).cast("int"))
    rows.repartition("src_bucket").sortWithinPartitions("src_bucket", "src", "dst").write.mode(mode).partitionBy("src_bucket").parquet(path)


def save_lists(pairs: DataFrame, path: str, mode: str = "overwrite", chunk: int = 100_000) -> None:
    from closurelake.operators.layout import chunked_lists

    chunked_lists(pairs, chunk=chunk).write.mode(mode).parquet(path)
