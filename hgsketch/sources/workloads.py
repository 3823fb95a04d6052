"""Graphs, hypergraphs and update streams built from the given tables.

Every builder takes (spark, sf_dir) and returns edges (members, mult); streams have seq, ts, members, sign.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..model import TAGS, as_set, canonical, text_vertex, vertex, vertices_of


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def pairs(df: DataFrame, a, b) -> DataFrame:
    return as_set(df.select(F.array(a, b).alias("members")))


def w01(spark, sf):
    return pairs(table(spark, sf, "orders"), vertex(F.col("o_custkey"), "customer"), vertex(F.col("o_orderkey"), "order"))


def w02(spark, sf):
    nation = F.col("n_nationkey")
    parts = [
        table(spark, sf, "nation").select(vertex(F.col("n_regionkey"), "region").alias("a"), vertex(nation, "nation").alias("b")),
        table(spark, sf, "supplier").select(vertex(F.col("s_nationkey"), "nation").alias("a"), vertex(F.col("s_suppkey"), "supplier").alias("b")),
        table(spark, sf, "customer").select(vertex(F.col("c_nationkey"), "nation").alias("a"), vertex(F.col("c_custkey"), "customer").alias("b")),
    ]
    return pairs(parts[0].unionByName(parts[1]).unionByName(parts[2]), F.col("a"), F.col("b"))


def _part_supplier(spark, sf, condition="true"):
    return pairs(table(spark, sf, "lineitem").filter(condition), vertex(F.col("l_partkey"), "part"), vertex(F.col("l_suppkey"), "supplier"))


def w03(spark, sf):
    return _part_supplier(spark, sf)


def w04(spark, sf):
    return _part_supplier(spark, sf, "l_quantity >= 49")


def w05(spark, sf):
    return _part_supplier(spark, sf, "l_quantity = 50")


def trade(spark, sf, condition="true") -> DataFrame:
    """lineitem with the nations of its supplier and customer. Spark picks the join strategies from the sizes."""
    lines = table(spark, sf, "lineitem").filter(condition).select("l_orderkey", "l_partkey", "l_suppkey", "l_extendedprice")
    orders = table(spark, sf, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    customers = table(spark, sf, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_nationkey")
    suppliers = table(spark, sf, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_nationkey")
    return lines.join(orders, "l_orderkey").join(customers, "o_custkey").join(suppliers, "l_suppkey")


def _nations(spark, sf, condition="true"):
    rows = trade(spark, sf, condition).filter("s_nationkey <> c_nationkey")
    return pairs(rows, vertex(F.col("s_nationkey"), "nation"), vertex(F.col("c_nationkey"), "nation"))


def w06(spark, sf):
    return _nations(spark, sf)


def w07(spark, sf):
    return _nations(spark, sf, "l_quantity = 50 and l_returnflag = 'R' and l_discount >= 0.09")


def w08(spark, sf):
    return pairs(trade(spark, sf), vertex(F.col("o_custkey"), "customer"), vertex(F.col("l_suppkey"), "supplier"))


def _user_k(spark, sf):
    k = F.get_json_object("props", "$.k").cast("long")
    return table(spark, sf, "events").select(F.col("event_id").alias("seq"), "ts", F.array_sort(F.array(vertex(F.col("user_id"), "user"), vertex(k, "k"))).alias("members"), "event_type")


def w09(spark, sf):
    return as_set(_user_k(spark, sf))


def w10(spark, sf):
    # the order is global, so the window has one partition: (user_id, event_id, ts) of the events only
    nxt = F.lead("user_id").over(Window.orderBy("ts", "event_id"))
    rows = table(spark, sf, "events").select("user_id", nxt.alias("other")).filter("other is not null and other <> user_id")
    return pairs(rows, vertex(F.col("user_id"), "user"), vertex(F.col("other"), "user"))


def order_sets(spark, sf, kind: str) -> DataFrame:
    """l_orderkey, members of any size: suppliers, parts or supplier nations of each order."""
    lines = table(spark, sf, "lineitem")
    if kind == "nation":
        lines = lines.select("l_orderkey", "l_suppkey").join(table(spark, sf, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_nationkey"), "l_suppkey")
    column = {"supplier": "l_suppkey", "part": "l_partkey", "nation": "s_nationkey"}[kind]
    return lines.groupBy("l_orderkey").agg(F.array_sort(F.collect_set(vertex(F.col(column), kind))).alias("members"))


def w11(spark, sf):
    return as_set(order_sets(spark, sf, "supplier"), 4)


def w12(spark, sf):
    return as_set(order_sets(spark, sf, "part"), 4)


def w13(spark, sf):
    return as_set(order_sets(spark, sf, "nation"), 4)


def w14(spark, sf):
    parts = table(spark, sf, "part").select(F.col("p_partkey").alias("l_partkey"), F.regexp_extract("p_brand", r"(\d+)", 1).cast("long").alias("brand"))
    rows = trade(spark, sf).join(parts, "l_partkey")
    return as_set(rows.select(F.array(vertex(F.col("brand"), "customer"), vertex(F.col("s_nationkey"), "region"), vertex(F.col("c_nationkey"), "nation")).alias("members")), 3)


def document_lines(spark, sf) -> DataFrame:
    """doc_id, line: lines of more than 20 characters that stand in two documents or more."""
    lines = table(spark, sf, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).filter(F.length("line") > 20).distinct()
    often = lines.groupBy("line").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("line")
    return lines.join(often, "line")


def w15(spark, sf):
    return pairs(document_lines(spark, sf), vertex(F.col("doc_id"), "doc"), text_vertex(F.col("line"), "line"))


def page_links(spark, sf) -> DataFrame:
    """host of a page, and the targets of its links."""
    hrefs = F.regexp_extract_all("html", F.lit(r'href="([^"]+)"'), F.lit(1))
    return table(spark, sf, "pages").select(F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1).alias("host"), F.explode(hrefs).alias("href"))


def w16(spark, sf):
    return pairs(page_links(spark, sf), text_vertex(F.col("host"), "page"), text_vertex(F.col("href"), "host"))


def _pack(batches):
    """Vectors as blocks: ids, length, values and norms of rows of one length; rows without a vector have no neighbours by cosine."""
    for batch in batches:
        by: dict[int, list] = {}
        for i, v in zip(batch.column("vec_id").to_pylist(), batch.column("embedding"), strict=True):
            if i is not None and v.is_valid and len(v):
                by.setdefault(len(v), []).append((i, v.values.to_numpy(zero_copy_only=False)))
        for n, own in by.items():
            for at in range(0, len(own), VECTORS):
                part = own[at : at + VECTORS]
                yield pa.RecordBatch.from_pydict({"n": pa.array([n], pa.int32()), "ids": [np.array([i for i, _ in part], np.int64).tobytes()], "vectors": [np.array([v for _, v in part], np.float32).tobytes()]})


#: Vectors of one block.
VECTORS = 512


def _nearest(k: int):
    """Pairs of blocks to the k nearest of each vector of the first block: by cosine to 9 places, then by id."""

    def unpacked(ids: bytes, vectors: bytes, n: int):
        v = np.frombuffer(vectors, np.float32).reshape(-1, n).astype(float)
        with np.errstate(invalid="ignore", divide="ignore"):
            return np.frombuffer(ids, np.int64), v / np.sqrt((v * v).sum(1))[:, None]

    def run(batches):
        best: dict[bytes, list] = {}  # per first block: rows, cosines and ids of the nearest so far
        for batch in batches:
            for n, ids, vectors, ids2, vectors2 in zip(*(batch.column(c).to_pylist() for c in ("n", "ids", "vectors", "ids2", "vectors2")), strict=True):
                (own, a), (other, b) = unpacked(ids, vectors, n), unpacked(ids2, vectors2, n)
                cos = np.round(a @ b.T, 9)
                cos[np.isnan(cos)] = -2.0  # a vector of zeros has no cosine and comes last
                cos[own[:, None] == other[None, :]] = -np.inf
                least = np.partition(cos, max(cos.shape[1] - k, 0), axis=1)[:, max(cos.shape[1] - k, 0)]
                row, col = np.nonzero((cos >= least[:, None]) & (cos > -np.inf))
                parts = [row, cos[row, col], other[col]]
                if ids in best:
                    parts = [np.concatenate(x) for x in zip(best[ids], parts, strict=True)]
                order = np.lexsort((parts[2], -parts[1], parts[0]))
                row = parts[0][order]
                nth = np.arange(len(row)) - np.searchsorted(row, row)
                best[ids] = [x[order][nth < k] for x in parts]
        for ids, (row, _, other) in best.items():
            yield pa.RecordBatch.from_pydict({"vec_id": np.frombuffer(ids, np.int64)[row], "other": other})

    return run


def neighbours(spark, sf, k: int = 4) -> DataFrame:
    """vec_id, other: the k nearest by cosine, ties by vec_id. All pairs are compared, block by block, by matrix products;
    the blocks of the table of vectors are broadcast in full."""
    e = table(spark, sf, "embeddings").select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<float>").alias("embedding"))
    blocks = e.repartition(64, "vec_id").mapInArrow(_pack, "n int, ids binary, vectors binary")
    other = blocks.select(F.col("n").alias("n2"), F.col("ids").alias("ids2"), F.col("vectors").alias("vectors2"))
    rows = blocks.join(F.broadcast(other), F.col("n") == F.col("n2")).select("n", "ids", "vectors", "ids2", "vectors2")
    return rows.mapInArrow(_nearest(k), "vec_id long, other long")


def w17(spark, sf):
    return pairs(neighbours(spark, sf), vertex(F.col("vec_id"), "doc"), vertex(F.col("other"), "doc"))


def w18(spark, sf):
    turn = lambda t: vertex(F.col("conv_id") * 1000 + t, "doc")
    c = table(spark, sf, "conversations").select("conv_id", "turn").distinct()
    nxt = c.select("conv_id", (F.col("turn") - 1).alias("turn"))
    return pairs(c.join(nxt, ["conv_id", "turn"]), turn(F.col("turn")), turn(F.col("turn") + 1))


def w18_vertices(spark, sf):
    return table(spark, sf, "conversations").select(vertex(F.col("conv_id") * 1000 + F.col("turn"), "doc").alias("vid")).distinct()


def w20(spark, sf):
    b = table(spark, sf, "benchmark").select("item_id", F.col("text").alias("passage"))
    rows = table(spark, sf, "documents").select("doc_id", "text").crossJoin(F.broadcast(b)).filter(F.contains("text", "passage"))
    return pairs(rows, vertex(F.col("doc_id"), "doc"), vertex(F.col("item_id"), "line"))


def w21(spark, sf) -> DataFrame:
    """Insertions at ship date; flag R deletes the same copy 30 days later."""
    lines = table(spark, sf, "lineitem").select((F.col("l_orderkey") * 10 + F.col("l_linenumber")).alias("seq"), F.col("l_shipdate").cast("timestamp_ntz").alias("ts"), F.array_sort(F.array(vertex(F.col("l_partkey"), "part"), vertex(F.col("l_suppkey"), "supplier"))).alias("members"), "l_returnflag")
    back = lines.filter("l_returnflag = 'R'").select("seq", (F.col("ts") + F.expr("interval 30 days")).alias("ts"), "members", F.lit(-1).alias("sign"))
    return lines.select("seq", "ts", "members", F.lit(1).alias("sign")).unionByName(back)


def w22(spark, sf) -> DataFrame:
    """Each event toggles its user-k pair."""
    from ..model import toggled

    return toggled(_user_k(spark, sf).select("seq", "ts", "members"))


def nation_classes(spark, sf) -> DataFrame:
    """region, segment, rest for each nation with customers: the code of the first letter of the segment that most of its
    customers are in (of equal ones the first), and its number of customers modulo 3."""
    c = table(spark, sf, "customer").groupBy("c_nationkey", F.ascii("c_mktsegment").alias("code")).agg(F.count(F.lit(1)).alias("n"))
    top = c.groupBy("c_nationkey").agg(F.max_by("code", F.struct(F.col("n"), -F.col("code"))).alias("segment"), (F.sum("n") % 3).alias("rest"))
    return top.join(table(spark, sf, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).select(F.col("n_regionkey").alias("region"), "segment", "rest")


def w24(spark, sf):
    at = [vertex(F.col(c), kind) for c, kind in (("region", "region"), ("segment", "nation"), ("rest", "customer"))]
    return as_set(nation_classes(spark, sf).select(F.array(*at).alias("members")), 3)


def w25(spark, sf):
    return pairs(nation_classes(spark, sf), vertex(F.col("region"), "region"), vertex(F.col("segment"), "nation"))


#: The 8-vertex graph that is 2-cut-degenerate but not 2-degenerate, and the hypergraph of rank 3 (fixed values).
EIGHT = [(1, 2), (1, 3), (2, 3), (2, 4), (3, 4), (5, 6), (5, 7), (6, 7), (6, 8), (7, 8), (1, 5), (4, 8)]
TRIPLES = [(1, 2, 3), (2, 3, 4), (1, 3, 4), (1, 2, 4), (4, 5, 6), (5, 6), (6, 7, 8), (5, 7, 8), (5, 6, 8), (5, 6, 7)]


def fixture(spark, edges: list[tuple]) -> DataFrame:
    return spark.createDataFrame([(list(e), 1) for e in edges], "members array<long>, mult long")


def fixture_eight(spark, sf=None):
    return fixture(spark, EIGHT)


def fixture_triples(spark, sf=None):
    return fixture(spark, TRIPLES)


#: rank and limbs of each workload's vertex ids.
SHAPE = {"fixture_triples": (3, 1), "w11": (4, 1), "w12": (4, 1), "w13": (4, 1), "w14": (3, 1), "w24": (3, 1), "w15": (2, 2), "w16": (2, 2)}


def build(name: str, spark, sf_dir: str) -> DataFrame:
    return globals()[name](spark, sf_dir)


__all__ = ["build", "canonical", "TAGS", "vertices_of"]
