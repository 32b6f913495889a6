"""Graphs built from the given tables, and reading of edges from files."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from bicount.operators.graph import BipartiteGraph, build_graph, portable_id


def load(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def _orders_lines(spark: SparkSession, d: str, left: str, right: str, where: Column | None = None, by: tuple[str, ...] = ()) -> BipartiteGraph:
    o, line = load(spark, d, "orders"), load(spark, d, "lineitem")
    df = o.join(line, o.o_orderkey == line.l_orderkey)
    return build_graph(df if where is None else df.where(where), left, right, by)


def purchase(spark: SparkSession, d: str, where: Column | None = None) -> BipartiteGraph:
    return _orders_lines(spark, d, "o_custkey", "l_partkey", where)


def cust_supp(spark: SparkSession, d: str, where: Column | None = None) -> BipartiteGraph:
    return _orders_lines(spark, d, "o_custkey", "l_suppkey", where)


def supply(spark: SparkSession, d: str, where: Column | None = None) -> BipartiteGraph:
    df = load(spark, d, "lineitem")
    return build_graph(df if where is None else df.where(where), "l_suppkey", "l_partkey")


def basket(spark: SparkSession, d: str) -> BipartiteGraph:
    return build_graph(load(spark, d, "lineitem", "l_orderkey", "l_partkey"), "l_orderkey", "l_partkey")


def user_prop(spark: SparkSession, d: str, by_day: bool = False) -> BipartiteGraph:
    df = load(spark, d, "events", "user_id", "props", "ts").withColumn("k", F.get_json_object("props", "$.k").cast("long"))
    return build_graph(df.withColumn("day", F.to_date("ts").cast("string")), "user_id", "k", ("day",) if by_day else ())


def user_type(spark: SparkSession, d: str) -> BipartiteGraph:
    return build_graph(load(spark, d, "events", "user_id", "event_type"), "user_id", portable_id("event_type"))


def words(df: DataFrame, id_col: str, text_col: str, min_len: int = 1, by: tuple[str, ...] = (), stop: tuple[str, ...] = (), lang: str | None = None) -> BipartiteGraph:
    """Id to distinct lower-cased runs of letters; word ids are portable hashes. ``stop`` words go; ``lang`` keeps rows of that language."""
    if lang is not None:
        df = df.where(F.col("lang") == lang)
    w = df.select(*by, F.col(id_col).alias("_id"), F.explode(F.split(F.lower(text_col), r"[^\p{L}]+")).alias("_w")).where((F.col("_w") != "") & (F.length("_w") >= min_len))
    w = w.where(~F.col("_w").isin(*stop)) if stop else w
    return build_graph(w, "_id", portable_id("_w"), by)


def doc_token(spark: SparkSession, d: str, by: tuple[str, ...] = ()) -> BipartiteGraph:
    return words(load(spark, d, "documents", "doc_id", "text", *by), "doc_id", "text", by=by)


def doc_longtoken(spark: SparkSession, d: str) -> BipartiteGraph:
    return words(load(spark, d, "documents", "doc_id", "text"), "doc_id", "text", min_len=8)


def conv_token(spark: SparkSession, d: str) -> BipartiteGraph:
    return words(load(spark, d, "conversations", "conv_id", "text"), "conv_id", "text")


def page_link(spark: SparkSession, d: str) -> BipartiteGraph:
    df = load(spark, d, "pages", "page_id", "html").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("href"))
    return build_graph(df, "page_id", portable_id("href"))


def page_host(spark: SparkSession, d: str) -> BipartiteGraph:
    """Page to hosts that its links name; attributes in either kind of quotes."""
    href = r"""(?i)href\s*=\s*["']([^"']*)["']"""
    df = load(spark, d, "pages", "page_id", "html").select("page_id", F.explode(F.regexp_extract_all("html", F.lit(href), 1)).alias("href"))
    host = F.regexp_extract("href", "^(?:https?:)?//([^/?#]+)", 1)
    return build_graph(df.withColumn("host", host).where("host <> ''"), "page_id", portable_id("host"))


def vec_dim(spark: SparkSession, d: str, threshold: float = 0.2) -> BipartiteGraph:
    df = load(spark, d, "embeddings", "vec_id", "embedding").select("vec_id", F.posexplode("embedding").alias("dim", "x")).where(F.col("x") > threshold)
    return build_graph(df, "vec_id", "dim")


GRAPHS: dict[str, Callable[[SparkSession, str], BipartiteGraph]] = {
    f.__name__: f for f in (purchase, supply, basket, cust_supp, user_prop, user_type, doc_token, doc_longtoken, conv_token, page_link, vec_dim)
}


# ---- files ------------------------------------------------------------------------------


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", **options: str) -> BipartiteGraph:
    """Edges (l, r) from Parquet, ORC, CSV, JSON, or a text edge list with # and % comment lines."""
    if fmt == "edgelist":
        rows = spark.read.text(path).where(~F.ltrim("value").rlike("^[#%]") & (F.trim("value") != ""))
        part = F.split(F.trim("value"), r"[\s,]+")
        return build_graph(rows.select(F.get(part, 0).cast("long").alias("l"), F.get(part, 1).cast("long").alias("r")), "l", "r")
    reader = spark.read.options(**options)
    if fmt in ("csv", "json"):
        reader = reader.schema("l long, r long")
    return build_graph(reader.format(fmt).load(path), "l", "r")


def write_edges(g: BipartiteGraph, path: str, fmt: str = "parquet", mode: str = "error") -> None:
    """Edges to files, partitioned by the graph keys if there are any."""
    df = g.edges
    if fmt == "edgelist":
        df.select(F.concat_ws(" ", "l", "r").alias("value")).write.mode(mode).text(path)
        return
    writer = df.write.mode(mode).format(fmt)
    (writer.partitionBy(*g.by) if g.by else writer).save(path)


def write_store(g: BipartiteGraph, name: str, buckets: int = 16) -> None:
    """Both orientations as tables bucketed and sorted by vertex, so adjacency joins don't shuffle."""
    for side, other in (("l", "r"), ("r", "l")):
        g.edges.select(*g.by, side, other).write.mode("overwrite").bucketBy(buckets, side).sortBy(side).saveAsTable(f"{name}_{side}")


def register_views(spark: SparkSession, sf_dir: str, *names: str) -> None:
    """Graphs as SQL views named edges_<graph>."""
    for n in names or GRAPHS:
        GRAPHS[n](spark, sf_dir).edges.createOrReplaceTempView(f"edges_{n}")


def write_report(tables: dict[str, DataFrame], path: str) -> None:
    """Named small tables into one folder of JSON lines (name, row)."""
    out = None
    for name, df in tables.items():
        rows = df.select(F.lit(name).alias("name"), F.to_json(F.struct("*")).alias("row"))
        out = rows if out is None else out.unionByName(rows)
    if out is not None:
        out.coalesce(1).write.json(path)
