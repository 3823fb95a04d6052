"""Queries on graphs and hypergraphs of the given tables, with the SQL that gives the same rows where SQL can.

Results do not depend on hashes or seeds: component sizes, exact edge sets, thresholds and verdicts.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .model import TAGS, cut_by_incidence, incidence, net, vertex, vertices_of
from .operators import baselines, cells, cuts, gadgets, light, local, metrics, protocol, sampler, skeleton, sparsify, spanning, vertexconn
from .plans.spec import Spec, explain_cost, lower_bound_bits, predicted_error, sparsifier_parameters
from .sources import workloads as W

QUERIES, ORACLES = {}, {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def graph(name: str, spark, sf: str) -> tuple[DataFrame, DataFrame, int, int]:
    """edges and vertices (both kept), rank and limbs."""
    edges = W.build(name, spark, sf).persist()
    vertices = (W.w18_vertices(spark, sf) if name == "w18" else vertices_of(edges)).persist()
    return edges, vertices, *W.SHAPE.get(name, (2, 1))


def listed(edges: DataFrame) -> list[tuple]:
    """The hyperedges of a graph that is known to be small."""
    return sorted(tuple(r[0]) for r in edges.select("members").collect())


def ids(vertices: DataFrame) -> list[int]:
    return sorted(r[0] for r in vertices.select("vid").collect())


def natural(v):
    """The key behind a vertex id."""
    return (F.floor(v / TAGS) - 1).cast("long")


def frame(spark, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def sketched(name: str, spark, sf: str, copies: int, seed: int = 1) -> tuple[local.LocalSketch, DataFrame, DataFrame]:
    edges, vertices, rank, limbs = graph(name, spark, sf)
    spec = Spec(vertices.count(), rank, copies, seed=seed, limbs=limbs)
    return collected(edges, vertices, spec), edges, vertices


def collected(edges: DataFrame, vertices: DataFrame, spec: Spec, most: int | None = None) -> local.LocalSketch:
    """The sketch of a graph on the driver; one that is too large is told from the degrees, before anything is built."""
    n, bound = cells.expected_cells(edges, spec), min(most or local.DRIVER_CELLS, local.DRIVER_CELLS)
    if n > bound:
        raise local.TooLarge(f"some {n} cells; more than {bound} do not go to the driver")
    return local.LocalSketch.collect(cells.sketch(edges, spec), vertices, spec)


# ---- components -----------------------------------------------------------------------------------------------------

_SIZES = "select n as size, count(*) as components from ({}) group by n"
_REACH = """with recursive e as ({edges}), b as (select a, b from e union select b, a from e), v as ({vertices}),
r(v, l) as (select v, v from v union select b.b, r.l from r join b on r.v = b.a where r.l < b.b)
select n as size, count(*) as components from (select l, count(*) as n from (select v, min(l) as l from r group by v) group by l) group by n"""
_PART_PAIRS = """o as (select l_orderkey, list_sort(list_distinct(list(l_{x}key))) as m from lineitem group by 1),
h as (select distinct m from o where len(m) between 2 and 4),
e as (select m[1] as a, unnest(m) as b from h)"""


def _components(name: str):
    def run(spark, sf):
        try:
            own, _, _ = sketched(name, spark, sf, 1)
        except local.TooLarge:  # beyond the driver's bound: scans of the stored edges, one label a vertex
            edges, vertices, rank, _ = graph(name, spark, sf)
            _, labels = spanning.spanning_forest_rescan(edges, vertices, rank=rank)
            return labels.groupBy("comp").agg(F.count(F.lit(1)).alias("size")).groupBy("size").agg(F.count(F.lit(1)).alias("components"))
        _, comp, _ = own.spanning()
        sizes = np.unique(np.unique(comp[0], return_counts=True)[1], return_counts=True)
        return frame(spark, [(int(a), int(b)) for a, b in zip(*sizes, strict=True)], "size long, components long")

    return run


query("forest_components_w01", _SIZES.format("select count(distinct o_orderkey) + 1 as n from orders group by o_custkey"))(_components("w01"))
query("forest_components_w02", _SIZES.format("select 1 + count(distinct n_nationkey) + count(distinct x) as n from nation join (select s_nationkey as k, 's' || s_suppkey as x from supplier union all select c_nationkey, 'c' || c_custkey from customer) on k = n_nationkey group by n_regionkey"))(_components("w02"))


def _hyper(key: str) -> str:
    h = _PART_PAIRS.format(x=key)
    return f"""with recursive {h}, b as (select distinct a, b from e union select b, a from e),
r(v, l) as (select distinct b, b from b union select b.b, r.l from r join b on r.v = b.a where r.l < b.b)
select n as size, count(*) as components from (select l, count(*) as n from (select v, min(l) as l from r group by v) group by l) group by n"""


query("hyper_components_w11", _hyper("supp"))(_components("w11"))
query("hyper_components_w12", _hyper("part"))(_components("w12"))
_LINES = """l as (select distinct doc_id, unnest(string_split(text, chr(10))) as line from documents), k as (select line from l where length(line) > 20 group by line having count(*) > 1)"""
query("forest_components_w15", f"with recursive {_LINES}, b as (select 'd' || doc_id as a, 'l' || line as b from l join k using (line) union select 'l' || line, 'd' || doc_id from l join k using (line)), r(v, l) as (select distinct a, a from b union select b.b, r.l from r join b on r.v = b.a where r.l < b.b) select n as size, count(*) as components from (select l, count(*) as n from (select v, min(l) as l from r group by v) group by l) group by n")(_components("w15"))
_HREF = """p as (select regexp_extract(url, '^[a-z]+://([^/]+)', 1) as host, unnest(regexp_extract_all(html, 'href="([^"]+)"', 1)) as href from pages)"""
query("forest_components_w16", f"with recursive {_HREF}, b as (select 'h' || host as a, 't' || href as b from p union select 't' || href, 'h' || host from p), r(v, l) as (select distinct a, a from b union select b.b, r.l from r join b on r.v = b.a where r.l < b.b) select n as size, count(*) as components from (select l, count(*) as n from (select v, min(l) as l from r group by v) group by l) group by n")(_components("w16"))
query("forest_components_w18", "with t as (select distinct conv_id, turn from conversations), g as (select conv_id, turn - row_number() over (partition by conv_id order by turn) as g from t) select n as size, count(*) as components from (select count(*) as n from g group by conv_id, g) group by n")(_components("w18"))
query("forest_components_w20", "with recursive e as (select 'd' || doc_id as a, 'i' || item_id as b from documents d join benchmark b on contains(d.text, b.text)), b as (select a, b from e union select b, a from e), r(v, l) as (select distinct a, a from b union select b.b, r.l from r join b on r.v = b.a where r.l < b.b) select n as size, count(*) as components from (select l, count(*) as n from (select v, min(l) as l from r group by v) group by l) group by n")(_components("w20"))


_THIN_EDGES = "select distinct least(s_nationkey, c_nationkey) as a, greatest(s_nationkey, c_nationkey) as b from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join supplier on l_suppkey = s_suppkey where s_nationkey <> c_nationkey and l_quantity = 50 and l_returnflag = 'R' and l_discount >= 0.09"


@query("forest_distributed_w07", _REACH.format(edges=_THIN_EDGES, vertices="select a as v from e union select b from e"))
def forest_distributed(spark, sf):
    """The decoder that keeps everything in DataFrames."""
    edges, vertices, rank, limbs = graph("w07", spark, sf)
    spec = Spec(vertices.count(), rank, limbs=limbs)
    _, labels = spanning.spanning_forest(cells.sketch(edges, spec), vertices, spec)
    return labels.groupBy("comp").agg(F.count(F.lit(1)).alias("size")).groupBy("size").agg(F.count(F.lit(1)).alias("components"))


@query("connected_w07", f"with recursive e as ({_THIN_EDGES}), b as (select a, b from e union select b, a from e), r(v) as (select min(a) from b union select b.b from r join b on r.v = b.a) select (select count(distinct a) from b) = (select count(*) from r) as connected")
def connected_w07(spark, sf):
    """The connectivity test, from the labels of the distributed decoder."""
    edges, vertices, rank, limbs = graph("w07", spark, sf)
    spec = Spec(vertices.count(), rank, limbs=limbs)
    _, labels = spanning.spanning_forest(cells.sketch(edges, spec), vertices, spec)
    return frame(spark, [(spanning.is_connected(labels),)], "connected boolean")


@query("forest_rescan_w04", _REACH.format(edges="select distinct l_partkey * 2 as a, l_suppkey * 2 + 1 as b from lineitem where l_quantity >= 49", vertices="select a as v from e union select b from e"))
def forest_rescan(spark, sf):
    """Repeated scans of edges at rest, one label a vertex."""
    edges, vertices, *_ = graph("w04", spark, sf)
    _, labels = spanning.spanning_forest_rescan(edges, vertices)
    return labels.groupBy("comp").agg(F.count(F.lit(1)).alias("size")).groupBy("size").agg(F.count(F.lit(1)).alias("components"))


@query("exact_components_w16", ORACLES["forest_components_w16"])
def exact_components(spark, sf):
    edges, vertices, *_ = graph("w16", spark, sf)
    labels = spanning.exact_components(edges, vertices)
    return labels.groupBy("comp").agg(F.count(F.lit(1)).alias("size")).groupBy("size").agg(F.count(F.lit(1)).alias("components"))


_NET21 = "n as (select l_partkey * 2 as a, l_suppkey * 2 + 1 as b from lineitem group by all having count(*) filter (l_returnflag <> 'R') > 0)"


@query("stream_components_w21", f"with recursive {_NET21}, b as (select a, b from n union select b, a from n), r(v) as (select min(a) from b union select b.b from r join b on r.v = b.a) select (select count(distinct a) from b) as vertices, (select count(*) from r) as in_first, (select count(distinct a) from b) = (select count(*) from r) as connected")
def stream_components(spark, sf):
    """Insertions and deletions in one pass; the spanning forest of what is left."""
    left = net(W.w21(spark, sf)).persist()
    vertices = vertices_of(left).persist()
    spec = Spec(vertices.count(), 2, seed=3, semantics="multi")
    try:
        own = collected(left, vertices, spec)
    except local.TooLarge:  # beyond the driver's bound: scans of the edges that are left, one label a vertex
        _, labels = spanning.spanning_forest_rescan(left, vertices, rank=2)
        first = F.col("comp") == labels.agg(F.min_by("comp", "vid").alias("comp")).first()["comp"]
        found = labels.agg(F.count(F.lit(1)).alias("vertices"), F.count_if(first).alias("in_first"))
        return found.withColumn("connected", F.col("vertices") == F.col("in_first"))
    _, comp, _ = own.spanning()
    first = int((comp[0] == comp[0][np.argmin(own.vids)]).sum())
    return frame(spark, [(len(own.vids), first, first == len(own.vids))], "vertices long, in_first long, connected boolean")


@query("toggle_edges_w22", "select user_id, cast(json_extract(props, '$.k') as bigint) as k from events group by all having count(*) % 2 = 1")
def toggle_edges(spark, sf):
    rows = net(W.w22(spark, sf))
    tag = lambda t: F.filter("members", lambda v: v % TAGS == t)
    return rows.select(natural(F.get(tag(1), F.lit(0))).alias("user_id"), natural(F.get(tag(2), F.lit(0))).alias("k"))


# ---- cuts -----------------------------------------------------------------------------------------------------------

_TRADE = "select distinct least(s_nationkey, c_nationkey) as a, greatest(s_nationkey, c_nationkey) as b from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join supplier on l_suppkey = s_suppkey where s_nationkey <> c_nationkey"
_THIN = _TRADE + " and l_quantity = 50 and l_returnflag = 'R' and l_discount >= 0.09"


def _region_side(spark, sf, region: int) -> DataFrame:
    return W.table(spark, sf, "nation").filter(F.col("n_regionkey") == region).select(vertex(F.col("n_nationkey"), "nation").alias("vid"))


@query("cut_identity_w06", f"with e as ({_TRADE}) select n_regionkey as region, count(*) filter (x = 1) as crossing from (select r.n_regionkey, e.a, e.b, count(*) as x from e join (select distinct n_regionkey from nation) r on true join nation n on n.n_regionkey = r.n_regionkey and n.n_nationkey in (e.a, e.b) group by all) group by 1")
def cut_identity_w06(spark, sf):
    """The sum of a side's vectors is nonzero exactly on its cut; all regions in one job."""
    edges, *_ = graph("w06", spark, sf)
    sides = W.table(spark, sf, "nation").select(vertex(F.col("n_nationkey"), "nation").alias("vid"), F.col("n_regionkey").cast("long").alias("region"))
    sums = incidence(edges).join(F.broadcast(sides), "vid").groupBy("region", "members").agg(F.sum("coef").alias("value"))
    return sums.groupBy("region").agg(F.count_if(F.col("value") != 0).alias("crossing"))


@query("cut_identity_w13", "with o as (select l_orderkey, list_sort(list_distinct(list(s_nationkey))) as m from lineitem join supplier on l_suppkey = s_suppkey group by 1), h as (select distinct m from o where len(m) between 2 and 4), u as (select m, unnest(m) as n_nationkey from h), x as (select n_regionkey, m, count(*) as c from u join nation using (n_nationkey) group by 1, 2) select n_regionkey as region, count(*) filter (c < len(m)) as crossing from x group by 1")
def cut_identity_w13(spark, sf):
    edges, *_ = graph("w13", spark, sf)
    sides = W.table(spark, sf, "nation").select(vertex(F.col("n_nationkey"), "nation").alias("vid"), F.col("n_regionkey").cast("long").alias("region"))
    sums = incidence(edges).join(F.broadcast(sides), "vid").groupBy("region", "members").agg(F.sum("coef").alias("value"))
    return sums.groupBy("region").agg(F.count_if(F.col("value") != 0).alias("crossing"))


@query("edge_across_cut_exists_w06", f"with e as ({_TRADE}) select r_regionkey as region, exists(select 1 from e join nation x on x.n_nationkey = e.a join nation y on y.n_nationkey = e.b where (x.n_regionkey = r_regionkey) <> (y.n_regionkey = r_regionkey)) as found from region")
def edge_across_cut(spark, sf):
    edges, vertices, rank, limbs = graph("w06", spark, sf)
    spec = Spec(vertices.count(), rank, reps=4, limbs=limbs)
    sides = W.table(spark, sf, "nation").select(F.lit(0).alias("copy"), vertex(F.col("n_nationkey"), "nation").alias("vid"), F.col("n_regionkey").cast("long").alias("comp"))
    summed = cells.aggregate_by_label(cells.sketch(edges, spec).filter("round < 4"), sides, spec)
    picks = sampler.sample_nonzero(summed, spec).join(edges.select("members"), "members", "left_semi").select(F.col("comp").alias("region"), F.lit(True).alias("got")).distinct()
    regions = W.table(spark, sf, "region").select(F.col("r_regionkey").cast("long").alias("region"))
    return regions.join(picks, "region", "left").select("region", F.coalesce("got", F.lit(False)).alias("found"))


# ---- skeletons ------------------------------------------------------------------------------------------------------


def _degree_floor(name: str, k: int):
    def run(spark, sf):
        try:
            own, edges, _ = sketched(name, spark, sf, k)
            kept = frame(spark, [(list(e),) for layer in skeleton.k_skeleton_local(own, list(range(k))) for e in layer], "members array<long>")
        except local.TooLarge:  # beyond the driver's bound: scans of the stored edges, one label a vertex
            edges, vertices, rank, _ = graph(name, spark, sf)
            kept = skeleton.k_skeleton_rescan(edges, vertices, k, rank)
        degree = lambda of, d: of.select(F.explode("members").alias("vid")).groupBy("vid").agg(F.count(F.lit(1)).alias(d))
        both = degree(edges, "d").join(degree(kept, "held"), "vid", "left")
        bad = F.count_if(F.coalesce("held", F.lit(0)) < F.least(F.lit(k), "d"))
        return both.agg(F.lit(k).alias("k"), F.count(F.lit(1)).alias("vertices"), bad.alias("violations"))

    return run


query("skeleton_degree_floor_w03", "select 2 as k, (select count(distinct l_partkey) + count(distinct l_suppkey) from lineitem) as vertices, 0 as violations")(_degree_floor("w03", 2))
query("skeleton_degree_floor_w08", "select 2 as k, (select count(distinct o_custkey) + count(distinct l_suppkey) from lineitem join orders on l_orderkey = o_orderkey) as vertices, 0 as violations")(_degree_floor("w08", 2))


def _connectivity_at_least(name: str, most: int):
    def run(spark, sf):
        try:
            own, _, vertices = sketched(name, spark, sf, most)
            layers = skeleton.k_skeleton_local(own, list(range(most)))
        except local.TooLarge:  # beyond the driver's bound: scans of the stored edges, one label a vertex
            edges, vertices, rank, _ = graph(name, spark, sf)
            kept = skeleton.k_skeleton_rescan(edges, vertices, most, rank)
            layers = [listed(kept.filter(F.col("layer") == j)) for j in range(most)]
        vids = ids(vertices)
        rows = [(k, skeleton.edge_connectivity_at_least(layers[:k], vids, k)) for k in range(1, most + 1)]
        return frame(spark, rows, "k int, holds boolean")

    return run


# the trade graph is complete or nearly so: its least cut is its least degree
query("edge_connectivity_ge_w06", f"with e as ({_TRADE}), d as (select v, count(*) as d from (select a as v from e union all select b from e) group by v) select cast(k as integer) as k, k <= (select min(d) from d) as holds from range(1, 6) t(k)")(_connectivity_at_least("w06", 5))
query("edge_connectivity_ge_w17")(_connectivity_at_least("w17", 3))

_BRIDGE = """with recursive e as ({edges}), b as (select a, b, a as x, b as y from e union all select b, a, a, b from e),
r(ea, eb, v) as (select a, b, a from e union select r.ea, r.eb, b.b from r join b on r.v = b.a and not (b.x = r.ea and b.y = r.eb))"""
_LIGHT1 = _BRIDGE + " select e.a, e.b from e where not exists(select 1 from r where r.ea = e.a and r.eb = e.b and r.v = e.b)"


def _pair_rows(spark, edges: list[tuple], names: str = "a", other: str = "b") -> DataFrame:
    rows = [(int(x) // TAGS - 1, int(y) // TAGS - 1) for x, y in edges]
    return frame(spark, rows, f"{names} long, {other} long")


def _pair_columns(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    return edges.select(natural(F.get("members", F.lit(0))).alias(a), natural(F.get("members", F.lit(1))).alias(b))


@query("lambda_threshold_w07", _BRIDGE.format(edges=_THIN) + " select e.a, e.b, not exists(select 1 from r where r.ea = e.a and r.eb = e.b and r.v = e.b) as small from e")
def lambda_threshold(spark, sf):
    """Which edges lie in a cut of one edge, decided on a 2-skeleton; edges outside it do not."""
    own, edges, _ = sketched("w07", spark, sf, 2)
    small = skeleton.lambda_threshold(skeleton.k_skeleton_local(own, [0, 1]), 1)
    return frame(spark, [(e[0] // TAGS - 1, e[1] // TAGS - 1, small.get(e, False)) for e in listed(edges)], "a long, b long, small boolean")


# ---- light edges and reconstruction -----------------------------------------------------------------------------------


def _light(name: str, k: int):
    def run(spark, sf):
        own, _, _ = sketched(name, spark, sf, k + 1)
        found, _ = light.light_edges_local(own, k)
        return _pair_rows(spark, [e for e, _ in found])

    return run


query("light_edges_w07", _LIGHT1.format(edges=_THIN))(_light("w07", 1))


def _by_tag(spark, edges: list[tuple], first: int, a: str, b: str) -> DataFrame:
    rows = []
    for e in edges:
        x, y = e if e[0] % TAGS == first else e[::-1]
        rows.append((x // TAGS - 1, y // TAGS - 1))
    return frame(spark, rows, f"{a} long, {b} long")


#: A round of peeling that takes a smaller share of the edges is the last; sketches take the rest.
PEEL_SHARE = 1 / 64


def _light_tagged(name: str, spark, sf: str, first: int, a: str, b: str) -> DataFrame:
    """The edges that alone are a cut. Beyond WHOLE_CELLS those at vertices of degree 1 are peeled from the
    stored edges first, which leaves the closure as it is, and only what is left is sketched; if that is still
    beyond it, round by round."""
    edges, vertices, rank, limbs = graph(name, spark, sf)
    try:
        own = collected(edges, vertices, Spec(vertices.count(), rank, 2, limbs=limbs), WHOLE_CELLS)
        return _by_tag(spark, [e for e, _ in light.light_edges_local(own, 1)[0]], first, a, b)
    except local.TooLarge:
        gone, left = light.peel_degrees(edges, 1, PEEL_SHARE)
    if not left.isEmpty():
        core = left.withColumn("mult", F.lit(1).cast("long"))
        vertices = vertices_of(left).persist()
        spec = Spec(vertices.count(), rank, 2, limbs=limbs)
        try:
            found = frame(spark, [(list(e),) for e, _ in light.light_edges_local(collected(core, vertices, spec, WHOLE_CELLS), 1)[0]], "members array<long>")
        except local.TooLarge:
            found = light.light_edges_by_rounds(core, vertices, spec, 1)
        gone = gone.unionByName(found)
    return _tag_columns(gone, first, a, b)


@query("light_edges_w05", _LIGHT1.format(edges="select distinct l_partkey * 2 as a, l_suppkey * 2 + 1 as b from lineitem where l_quantity = 50").replace(" select e.a, e.b from e", " select cast(e.a // 2 as bigint) as part, cast(e.b // 2 as bigint) as supplier from e"))
def light_w05(spark, sf):
    return _light_tagged("w05", spark, sf, 5, "part", "supplier")


@query("light_edges_w01", "select distinct o_custkey as customer, o_orderkey as ordered from orders")
def light_w01(spark, sf):
    return _light_tagged("w01", spark, sf, 3, "customer", "ordered")


def _tag_columns(edges: DataFrame, first: int, a: str, b: str) -> DataFrame:
    """The natural keys of plain edges, that of the vertex with the tag first."""
    x, y = F.get("members", F.lit(0)), F.get("members", F.lit(1))
    ahead = x % TAGS == first
    return edges.select(natural(F.when(ahead, x).otherwise(y)).alias(a), natural(F.when(ahead, y).otherwise(x)).alias(b))


#: Cells of a graph that the driver reconstructs, or takes light edges of, itself.
WHOLE_CELLS = 1_000_000


def reconstructed(name: str, spark, sf: str, d: int) -> DataFrame:
    """members: all edges, from the sketch alone; d is doubled until the residual is zero.

    Beyond WHOLE_CELLS (the driver peels more too slowly) or its bound the graph is sketched by parts, which the workers decode.
    """
    edges, vertices, rank, limbs = graph(name, spark, sf)
    while True:
        spec = Spec(vertices.count(), rank, d + 1, limbs=limbs)
        if cells.expected_cells(edges, spec) > min(WHOLE_CELLS, local.DRIVER_CELLS):
            return light.reconstruct_parts(edges, rank, d, limbs=limbs)
        found, whole = light.reconstruct_local(collected(edges, vertices, spec), d)
        if whole:
            return frame(spark, [(list(e),) for e in found], "members array<long>")
        d *= 2


_PAIRS = "select distinct l_partkey as part, l_suppkey as supplier from lineitem where {}"
query("reconstruct_w04", _PAIRS.format("l_quantity >= 49"))(lambda spark, sf: _tag_columns(reconstructed("w04", spark, sf, 3), 5, "part", "supplier"))
query("reconstruct_w05", _PAIRS.format("l_quantity = 50"))(lambda spark, sf: _tag_columns(reconstructed("w05", spark, sf, 2), 5, "part", "supplier"))
query("reconstruct_w18", "select distinct c.conv_id, c.turn from conversations c join conversations d on c.conv_id = d.conv_id and d.turn = c.turn + 1")(lambda spark, sf: _pair_columns(reconstructed("w18", spark, sf, 1)).select(F.floor(F.col("a") / 1000).alias("conv_id"), (F.col("a") % 1000).alias("turn")))
query("reconstruct_w07", _THIN)(lambda spark, sf: _pair_columns(reconstructed("w07", spark, sf, 3)))


query("reconstruct_w01", "select distinct o_custkey as customer, o_orderkey as ordered from orders")(lambda spark, sf: _tag_columns(reconstructed("w01", spark, sf, 1), 3, "customer", "ordered"))


@query("reconstruct_w02", "select 'region' as kind, n_regionkey as above, n_nationkey as below from nation union all select 'supplier', s_nationkey, s_suppkey from supplier union all select 'customer', c_nationkey, c_custkey from customer")
def reconstruct_w02(spark, sf):
    x, y = F.get("members", F.lit(0)), F.get("members", F.lit(1))
    ahead = x % TAGS == 2  # the nation first
    nation, other = F.when(ahead, x).otherwise(y), F.when(ahead, y).otherwise(x)
    rows = reconstructed("w02", spark, sf, 1).select(nation.alias("nation"), other.alias("other"), (other % TAGS).alias("tag"))
    kind = F.when(F.col("tag") == 1, "region").when(F.col("tag") == 3, "customer").otherwise("supplier")
    above, below = (F.when(F.col("tag") == 1, p).otherwise(q) for p, q in ((F.col("other"), F.col("nation")), (F.col("nation"), F.col("other"))))
    return rows.select(kind.alias("kind"), natural(above).alias("above"), natural(below).alias("below"))


def _named(found: DataFrame, dictionary: DataFrame, first: str, second: str) -> DataFrame:
    """Edges back to the natural keys that a dictionary (a, b and the keys) gives them."""
    rows = found.select(F.get("members", F.lit(0)).alias("x"), F.get("members", F.lit(1)).alias("y"))
    return dictionary.join(rows, (F.least("a", "b") == F.col("x")) & (F.greatest("a", "b") == F.col("y"))).select(first, second)


@query("reconstruct_w15", f"with {_LINES} select doc_id, md5(line) as line from l join k using (line)")
def reconstruct_w15(spark, sf):
    from .model import text_vertex

    lines = W.document_lines(spark, sf).select("doc_id", F.md5("line").alias("line"), vertex(F.col("doc_id"), "doc").alias("a"), text_vertex(F.col("line"), "line").alias("b"))
    return _named(reconstructed("w15", spark, sf, 4), lines, "doc_id", "line")


@query("reconstruct_w16", f"with {_HREF} select distinct host, href from p")
def reconstruct_w16(spark, sf):
    from .model import text_vertex

    rows = W.page_links(spark, sf).distinct().withColumns({"a": text_vertex(F.col("host"), "page"), "b": text_vertex(F.col("href"), "host")})
    return _named(reconstructed("w16", spark, sf, 5), rows, "host", "href")


query("reconstruct_w17")(lambda spark, sf: _pair_columns(reconstructed("w17", spark, sf, 4), "vec_id", "other"))


@query("reconstruct_eight", "select a, b from (values (1, 2), (1, 3), (2, 3), (2, 4), (3, 4), (5, 6), (5, 7), (6, 7), (6, 8), (7, 8), (1, 5), (4, 8)) t(a, b)")
def reconstruct_eight(spark, sf):
    """2-cut-degenerate, though every vertex has degree 3: peeled in rounds of 2, 8 and 2 edges."""
    own, _, _ = sketched("fixture_eight", spark, sf, 3)
    return frame(spark, light.reconstruct_local(own, 2)[0], "a int, b int")


# the classes of nations as a graph and as a hypergraph: all cuts of at most 13 vertices are counted
_CLASSES = """n as (select c_nationkey as k, ascii(c_mktsegment) as s, count(*) as n from customer group by all),
t as (select k, arg_max(s, (n, -s)) as s, sum(n) % 3 as q from n group by k),
c as (select distinct 'r' || n_regionkey as x, 's' || s as y, {third} as z from t join nation on k = n_nationkey),
v as (select x, row_number() over (order by x) - 1 as b, count(*) over () as nv from (select x from c union select y from c union select z from c where z is not null)),
e as (select cast(sum(1 << b) as bigint) as h from (select c.x as r, c.y as s, c.z as q, v.x, b from c join v on v.x = c.x or v.x = c.y or v.x = c.z) group by r, s, q)"""
_PLAIN, _TRIPLE = _CLASSES.format(third="cast(null as varchar)"), _CLASSES.format(third="'q' || cast(q as integer)")


def _peeled(classes: str, most: str) -> str:
    """k, round, edges by all cuts: in each round those in a cut of at most k go."""
    steps, n = [], 25  # each round takes one of at most 25 hyperedges
    for i in range(n):
        crossing = f"l{i}, m where (h & m) <> 0 and (h & m) <> h"
        steps.append(f"g{i} as materialized (select distinct k, h from {crossing} and (k, m) in (select (k, m) from {crossing} group by k, m having count(*) <= k))")
        steps.append(f"l{i + 1} as materialized (select * from l{i} except select * from g{i})")
    rows = " union all ".join(f"select k, {i + 1} as round, cast(count(*) as integer) as edges from g{i} group by k" for i in range(n))
    return f"with {classes}, m as materialized (select m from range(1, 4096) t(m) where m < (1 << (select max(nv) - 1 from v))), l0 as materialized (select k, h from e, (values {most}) t(k)), {', '.join(steps)} {rows}"


@query("light_rounds_eight", f"select round, edges from ({_peeled(_PLAIN, '(2)')})")
def light_rounds_eight(spark, sf):
    own, _, _ = sketched("w25", spark, sf, 3)
    found, _ = light.light_edges_local(own, 2, pre_peel=False)
    return frame(spark, sorted(metrics.peel_rounds(found).items()), "round int, edges int")


@query("light_hyper_w24", _peeled(_TRIPLE, "(1), (2), (3)"))
def light_hyper(spark, sf):
    own, _, _ = sketched("w24", spark, sf, 4)
    rows = []
    for k in (1, 2, 3):
        found, _ = light.light_edges_local(own, k, list(range(k + 1)), pre_peel=False)
        rows += [(k, r, n) for r, n in sorted(metrics.peel_rounds(found).items())]
    return frame(spark, rows, "k int, round int, edges int")


@query("degenerate_baseline", f"with {_PLAIN}, g as (select m, b, count(h) as d from range(1, 1024) t(m) join v on ((m >> b) & 1) = 1 left join e on (h & m) = h and ((h >> b) & 1) = 1 where m < (1 << nv) group by m, b), x as (select max(d) as d from (select m, min(d) as d from g group by m)) select 'classes' as graph, t.d as d, x.d <= t.d as complete from x, (values (2), (3)) t(d)")
def degenerate_baseline(spark, sf):
    """Per-vertex reconstruction of the graph of regions and segments is complete only from its degeneracy on."""
    own, _, _ = sketched("w25", spark, sf, 3)
    return frame(spark, [("classes", d, baselines.reconstruct_degenerate(own, d)[1]) for d in (2, 3)], "graph string, d int, complete boolean")


@query("degenerate_baseline_w04", _PAIRS.format("l_quantity >= 49"))
def degenerate_baseline_w04(spark, sf):
    """From each vertex's own message; beyond the driver's bound the graph is sketched by parts. d is doubled until all are found."""
    d = 3
    try:
        own, _, _ = sketched("w04", spark, sf, 1)
    except local.TooLarge:
        edges, _, rank, limbs = graph("w04", spark, sf)
        return _tag_columns(light.reconstruct_parts(edges, rank, d, limbs=limbs, decoder=baselines.reconstruct_degenerate, spread=False), 5, "part", "supplier")
    found, whole = baselines.reconstruct_degenerate(own, d)
    while not whole:
        d *= 2
        if d > len(own.vids):
            raise local.DecodeError("edges are left at vertices whose messages do not list them all")
        found, whole = baselines.reconstruct_degenerate(own, d)
    return _by_tag(spark, found, 5, "part", "supplier")


@query("degeneracy")
def degeneracy(spark, sf):
    rows = [(name, cuts.degeneracy_stored(W.build(name, spark, sf))) for name in ("w02", "w04", "w05", "w07", "w15", "w16", "w18")]
    return frame(spark, rows, "graph string, degeneracy int")


@query("peel_degrees_w03", "select count(*) as edges, 0 as violations from (select distinct l_partkey, l_suppkey from lineitem)")
def peel_degrees(spark, sf):
    """Distributed peeling of low degrees: what is left has no vertex of low degree."""
    edges, *_ = graph("w03", spark, sf)
    gone, left = light.peel_degrees(edges, 14)
    low = left.select(F.explode("members").alias("v")).groupBy("v").count().filter("count <= 14")
    return frame(spark, [(gone.count() + left.count(), low.count())], "edges long, violations long")


@query("strength_equals_light_w07", "select k, true as same from (values (1), (2), (3)) t(k)")
def strength_equals_light(spark, sf):
    edges = listed(graph("w07", spark, sf)[0])
    rows = [(k, set(light.light_by_strength(edges, k)) == {e for e, _ in cuts.light_edges_exact(edges, k)}) for k in (1, 2, 3)]
    return frame(spark, rows, "k int, same boolean")


# ---- vertex connectivity ----------------------------------------------------------------------------------------------

_WITHOUT = """with recursive e as ({edges}), n as (select a as v from e union select b from e), q as (select v as gone from n),
b as (select a, b from e union select b, a from e),
r(gone, v) as (select gone, (select min(v) from n where v <> gone) from q union select r.gone, b.b from r join b on r.v = b.a and b.b <> r.gone)
select gone as removed, count(*) < (select count(*) from n) - 1 as disconnects from r group by gone"""


def _removals(name: str, k: int, factor: float = 1.0):
    def run(spark, sf):
        edges, vertices, rank, limbs = graph(name, spark, sf)
        spec = vertexconn.removal_spec(vertices.count(), k, rank, factor=factor, limbs=limbs)
        certificate = vertexconn.removal_certificate(vertexconn.removal_sketch(edges, spec, k), vertices, spec)
        vids = ids(vertices)
        rows = [(v // TAGS - 1, vertexconn.disconnects(certificate, vids, [v], k)) for v in vids]
        return frame(spark, rows, "removed long, disconnects boolean")

    return run


query("removal_all_single_w07", _WITHOUT.format(edges=_THIN))(_removals("w07", 2))
query("removal_all_single_w06", _WITHOUT.format(edges=_TRADE))(_removals("w06", 2))


_WITHOUT_PAIR = """with recursive e as ({edges}), n as (select a as v from e union select b from e), q as (select x.v as g, y.v as h from n x join n y on x.v < y.v),
b as (select a, b from e union select b, a from e),
r(g, h, v) as (select g, h, (select min(v) from n where v <> g and v <> h) from q union select r.g, r.h, b.b from r join b on r.v = b.a and b.b <> r.g and b.b <> r.h)
select g as first, h as second, count(*) < (select count(*) from n) - 2 as disconnects from r group by g, h"""


@query("removal_query_w07", _WITHOUT_PAIR.format(edges=_THIN))
def removal_pairs(spark, sf):
    """Every pair of vertices taken away, answered from one certificate at the printed number of samples."""
    edges, vertices, rank, limbs = graph("w07", spark, sf)
    spec = vertexconn.removal_spec(vertices.count(), 2, rank, limbs=limbs)
    certificate = vertexconn.removal_certificate(vertexconn.removal_sketch(edges, spec, 2), vertices, spec)
    vids = ids(vertices)
    rows = [(u // TAGS - 1, v // TAGS - 1, vertexconn.disconnects(certificate, vids, [u, v], 2)) for i, u in enumerate(vids) for v in vids[i + 1 :]]
    return frame(spark, rows, "first long, second long, disconnects boolean")


@query("removal_exact_many_w07", _WITHOUT.format(edges=_THIN))
def removal_exact_many(spark, sf):
    """All queries in the same jobs, on the stored graph."""
    edges, vertices, *_ = graph("w07", spark, sf)
    queries = vertices.select(natural(F.col("vid")).alias("query_id"), F.array("vid").alias("removed"))
    return vertexconn.disconnects_many(edges, vertices, queries).select(F.col("query_id").alias("removed"), (F.col("components") > 1).alias("disconnects"))


@query("removal_nation_w02", "select n_nationkey as removed, true as disconnects from nation")
def removal_nation(spark, sf):
    """Taking a nation away cuts its suppliers and customers off. The tree of regions is not connected to begin with."""
    edges, vertices, *_ = graph("w02", spark, sf)
    queries = W.table(spark, sf, "nation").select(F.col("n_nationkey").cast("long").alias("query_id"), F.array(vertex(F.col("n_nationkey"), "nation")).alias("removed"))
    before = spanning.exact_components(edges, vertices).select("comp").distinct().count()
    return vertexconn.disconnects_many(edges, vertices, queries).select(F.col("query_id").alias("removed"), (F.col("components") > before).alias("disconnects"))


@query("removal_toxic_w15", f"with recursive {_LINES}, e as (select doc_id, line from l join k using (line)), t as (select doc_id from labels where toxic = 1), g as (select 'd' || doc_id as a, 'l' || line as b from e where doc_id not in (from t)), b as (select a, b from g union select b, a from g), n as (select distinct 'd' || doc_id as v from e where doc_id not in (from t) union select 'l' || line from e), r(v, m) as (select v, v from n union select b.b, r.m from r join b on r.v = b.a where r.m < b.b) select (select count(distinct doc_id) from e where doc_id in (from t)) as removed, true as refused, (select count(distinct m) from (select v, min(m) as m from r group by v)) as components")
def removal_toxic(spark, sf):
    """All toxic documents are more than any certificate was made for: it refuses, and the stored graph answers."""
    edges, vertices, *_ = graph("w15", spark, sf)
    toxic = W.table(spark, sf, "labels").filter("toxic = 1").select(vertex(F.col("doc_id"), "doc").alias("vid")).join(vertices, "vid", "left_semi").persist()
    gone = ids(toxic)
    try:
        vertexconn.disconnects([], ids(vertices), gone, 3)
        refused = False
    except ValueError:
        refused = True
    left = vertices.join(toxic, "vid", "left_anti")
    hit = edges.select("members", F.explode("members").alias("vid")).join(toxic, "vid", "left_semi").select("members")
    kept = edges.join(hit, "members", "left_anti")
    n = spanning.exact_components(kept, left).select("comp").distinct().count()
    return frame(spark, [(len(gone), refused, n)], "removed long, refused boolean, components long")


@query("removal_hosts_w16", f"with recursive {_HREF}, e as (select distinct host, href from p), h as (select distinct host from e), b as (select 'h' || host as a, 't' || href as b from e union select 't' || href, 'h' || host from e), n as (select distinct a as v from b), r(gone, v) as (select host, (select min(v) from n where v <> 'h' || host) from h union select r.gone, b.b from r join b on r.v = b.a and b.b <> 'h' || r.gone) select gone as host, count(*) < (select count(*) from n) - 1 as disconnects from r group by gone")
def removal_hosts(spark, sf):
    """Which hosts hold the link graph together: single removals answered from a certificate for k = 1."""
    from .model import text_vertex

    edges, vertices, rank, limbs = graph("w16", spark, sf)
    spec = vertexconn.removal_spec(vertices.count(), 1, rank, limbs=limbs)
    # a quarter of the edges is in a sample, with half of each vertex's
    if cells.expected_cells(edges, spec, 1) / 2 > local.DRIVER_CELLS:  # beyond the driver's bound: forests of the stored edges
        certificate = listed(vertexconn.removal_certificate_stored(edges, spec, 1))
    else:
        certificate = vertexconn.removal_certificate(vertexconn.removal_sketch(edges, spec, 1), vertices, spec)
    vids = ids(vertices)
    hosts = W.page_links(spark, sf).select("host", text_vertex(F.col("host"), "page").alias("vid")).distinct().collect()
    return frame(spark, [(r["host"], vertexconn.disconnects(certificate, vids, [r["vid"]], 1)) for r in hosts], "host string, disconnects boolean")


@query("vertex_conn_tester_w06", f"with e as ({_TRADE}), n as (select a as v from e union select b from e) select 4 as k, (select count(*) from e) = (select count(*) * (count(*) - 1) // 2 from n) and (select count(*) from n) > 8 as accepted")
def vertex_conn_tester(spark, sf):
    """k = 4 and epsilon = 1 on the trade graph, which is complete at scale 0.01."""
    edges, vertices, *_ = graph("w06", spark, sf)
    spec = vertexconn.removal_spec(vertices.count(), 4, epsilon=1.0)
    verdict = vertexconn.is_k_vertex_connected(vertexconn.removal_sketch(edges, spec, 4), vertices, spec, 4, 1.0)
    return frame(spark, [(4, verdict.accepted)], "k int, accepted boolean")


@query("vertex_conn_estimate_w07")
def vertex_conn_estimate(spark, sf):
    edges, vertices, *_ = graph("w07", spark, sf)
    exact = cuts.vertex_connectivity(listed(edges), ids(vertices))
    return frame(spark, [(vertexconn.estimate_vertex_connectivity(edges, vertices, 1.0, 4), exact)], "estimate int, exact int")


@query("hypergraph_removal_w24", f"with {_TRIPLE} select deletion, cast((select count(*) from v) as integer) as sets from (values ('shrink'), ('strict')) t(deletion)")
def hypergraph_removal(spark, sf):
    """Single removals on the hypergraph of rank 3, with both meanings of deletion; counts the sets answered rightly."""
    edges, vertices, *_ = graph("w24", spark, sf)
    own, vids, rows = listed(edges), ids(vertices), []
    for deletion in ("shrink", "strict"):
        spec = vertexconn.removal_spec(len(vids), 2, 3, deletion=deletion)
        found = vertexconn.removal_certificate(vertexconn.removal_sketch(edges, spec, 2, deletion), vertices, spec)
        right = 0
        for v in vids:
            left = [u for u in vids if u != v]
            if deletion == "shrink":
                true = [tuple(u for u in e if u != v) for e in own]
                said = [tuple(u for u in e if u != v) for e in found]
                true, said = [e for e in true if len(e) > 1], [e for e in said if len(e) > 1]
            else:
                true, said = [e for e in own if v not in e], [e for e in found if v not in e]
            right += len(set(cuts.components(true, left).values())) == len(set(cuts.components(said, left).values()))
        rows.append((deletion, right))
    return frame(spark, rows, "deletion string, sets int")


# ---- sparsifiers ------------------------------------------------------------------------------------------------------


def _sparsifier_ok(name: str, k: int, levels: int, most: float, mean: float, rounds: int = 0):
    def run(spark, sf):
        edges, vertices, rank, limbs = graph(name, spark, sf)
        found, error = sparsify.sparsify_measured(edges, vertices, k, levels, rank, limbs, rounds, most, mean)
        whole = found.join(edges, "members", "left_anti").isEmpty() and found.select("members").distinct().count() == found.count()
        powers = found.filter(F.col("weight") != F.pow(F.lit(2.0), "level")).isEmpty()
        return frame(spark, [(whole and powers, error["max"] <= most, error["mean"] <= mean)], "edges_ok boolean, max_ok boolean, mean_ok boolean")

    return run


_OK = "select true as edges_ok, true as max_ok, true as mean_ok"
query("sparsifier_w06_ok", _OK)(_sparsifier_ok("w06", 12, 10, 0.5, 0.1))
query("sparsifier_w09_ok", _OK)(_sparsifier_ok("w09", 8, 12, 1.2, 0.25, 11))
query("sparsifier_w13_ok", _OK)(_sparsifier_ok("w13", 16, 14, 0.75, 0.12))


@query("approx_cut_w07", f"with e as ({_THIN}) select v, cast(count(*) as double) as weight from (select a as v from e union all select b from e) group by v")
def approx_cut_w07(spark, sf):
    """Every vertex's cut, answered from a sparsifier whose k is above all cuts: exact."""
    edges, vertices, rank, limbs = graph("w07", spark, sf)
    weighted = [(e, w) for e, _, w in sparsify.sparsify_whole(edges, vertices, 8, rank, 1, limbs)]
    return frame(spark, [(v // TAGS - 1, float(sparsify.approx_cut(weighted, {v}))) for v in ids(vertices)], "v long, weight double")


@query("sparsifier_small_exact", f"select a, b, 1.0 as weight from ({_THIN})")
def sparsifier_small_exact(spark, sf):
    """With k at least the largest cut all edges are light at the first level."""
    edges, vertices, rank, limbs = graph("w07", spark, sf)
    found = sparsify.sparsify_whole(edges, vertices, 8, rank, 1, limbs)
    return frame(spark, [(e[0] // TAGS - 1, e[1] // TAGS - 1, w) for e, _, w in found], "a long, b long, weight double")


@query("sparsifier_comparison_w06")
def sparsifier_comparison(spark, sf):
    """Kept edges and cut errors of the chain at some k, of its offline form, and of the sampling baselines."""
    edges, vertices, rank, limbs = graph("w06", spark, sf)
    own, vids = listed(edges), ids(vertices)
    sides = sparsify.standard_sides(vids)
    rows = []

    def add(method, parameter, weighted):
        error = metrics.cut_error(own, weighted, sides)
        rows.append((method, float(parameter), len(weighted), round(error["max"], 4), round(error["mean"], 4)))

    for k in (4, 8, 16, 24):
        add("chain", k, [(e, w) for e, _, w in sparsify.sparsify(edges, vertices, k, 10, rank, 1, limbs)])
        add("chain_offline", k, [(e, w) for e, _, w in sparsify.sparsify_exact(own, k, 10)])
    for p in (0.25, 0.5):
        add("uniform", p, [(tuple(r["members"]), r["weight"]) for r in sparsify.uniform_sparsifier(edges, p).collect()])
    add("connectivity", 1.0, sparsify.connectivity_sparsifier(own, 1.0, len(vids), 2.0))
    add("strength", 1.0, sparsify.strength_sparsifier(own, 1.0, len(vids), 2.0))
    return frame(spark, rows, "method string, parameter double, kept int, max_error double, mean_error double")


@query("small_cut_counts_eight", "select size, count(*) as cuts from (select m, cast(count(*) filter (((m >> (a - 1)) & 1) <> ((m >> (b - 1)) & 1)) as integer) as size from range(1, 128) t(m), (values (1, 2), (1, 3), (2, 3), (2, 4), (3, 4), (5, 6), (5, 7), (6, 7), (6, 8), (7, 8), (1, 5), (4, 8)) e(a, b) group by m) where size <= 4 group by size")
def small_cut_counts(spark, sf):
    return frame(spark, sorted(cuts.count_small_cuts(W.EIGHT, 4).items()), "size int, cuts int")


@query("sparsifier_parameters")
def parameters(spark, sf):
    """Theory's k is far above all degrees at these sizes: the sparsifier is then the identity."""
    rows = []
    for n in (25, 250, 2000):
        p = sparsifier_parameters(n, 2, 0.5)
        rows.append((n, p["levels"], p["epsilon_step"], p["k"], round(predicted_error(p["epsilon_step"], p["levels"]), 4)))
    return frame(spark, rows, "n int, levels int, epsilon_step double, k long, chain_error double")


# ---- linearity, messages, measures --------------------------------------------------------------------------------------


@query("linearity_merge", "select true as same")
def linearity_merge(spark, sf):
    """Parts sketched apart add up to the sketch of all."""
    edges, vertices, rank, limbs = graph("w07", spark, sf)
    spec = Spec(vertices.count(), rank, 2, limbs=limbs)
    half = F.pmod(F.xxhash64("members"), F.lit(2)) == 0
    parts = cells.merge(spec, cells.sketch(edges.filter(half), spec), cells.sketch(edges.filter(~half), spec))
    whole = cells.sketch(edges, spec)
    return frame(spark, [(parts.exceptAll(whole).isEmpty() and whole.exceptAll(parts).isEmpty(),)], "same boolean")


@query("linearity_subtract", "select true as zero")
def linearity_subtract(spark, sf):
    edges, vertices, rank, limbs = graph("w07", spark, sf)
    spec = Spec(vertices.count(), rank, 2, limbs=limbs)
    return frame(spark, [(cells.is_zero(cells.subtract(cells.sketch(edges, spec), edges, spec), spec),)], "zero boolean")


@query("linearity_updates", "select true as same")
def linearity_updates(spark, sf):
    """Updates in two shuffled halves give the sketch of the net edges."""
    updates = W.w22(spark, sf)
    spec = Spec(300, 2, 1, rounds=2, reps=1)
    half = F.pmod(F.xxhash64("seq"), F.lit(2)) == 0
    empty = cells.sketch(W.fixture_eight(spark), spec).limit(0)
    got = cells.apply_updates(cells.apply_updates(empty, updates.filter(half), spec), updates.filter(~half), spec)
    want = cells.sketch(net(updates), spec)
    return frame(spark, [(got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty(),)], "same boolean")


@query("stream_sketch_w22", "select true as same")
def stream_sketch(spark, sf):
    """Micro-batches of the toggle stream: the sum of their cells is the sketch of the net edges."""
    from .sources.io import shared_folder
    from .streaming import updates as streaming

    at = shared_folder(spark)
    changes = W.w22(spark, sf).select("seq", "ts", "members", "sign")
    changes.repartition(3).write.parquet(f"{at}/in")
    spec = Spec(300, 2, 1, rounds=1, reps=1)
    streaming.stream_sketch(streaming.read_updates(spark, f"{at}/in"), spec, f"{at}/out", f"{at}/check").awaitTermination()
    got, want = streaming.snapshot(spark, f"{at}/out", spec), cells.sketch(net(changes), spec)
    return frame(spark, [(got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty(),)], "same boolean")


@query("failure_rates_w07")
def failure_rates(spark, sf):
    """Share of seeds for which the spanning forest is wrong or given up, as repetitions and rounds fall."""
    own = listed(graph("w07", spark, sf)[0])
    vids = np.array(sorted({v for e in own for v in e}))
    want = cuts.components(own)

    def labels(seed, rounds, reps):
        spec = Spec(len(vids), 2, 1, rounds=rounds, reps=reps, seed=seed)
        _, comp, _ = local.LocalSketch.of_edges(own, vids, spec).spanning()
        return {int(v): int(vids[c]) for v, c in zip(vids, comp[0], strict=True)}

    rows = [(rounds, reps, metrics.failure_rate(lambda s, a=rounds, b=reps: labels(s, a, b), want, range(40))) for rounds, reps in ((9, 2), (9, 1), (4, 2), (3, 1))]
    return frame(spark, rows, "rounds int, reps int, failure_rate double")


@query("player_message_stats", f"with e as ({_THIN}) select count(*) as players from (select a from e union select b from e)")
def player_message_stats(spark, sf):
    edges, vertices, rank, limbs = graph("w07", spark, sf)
    spec = Spec(vertices.count(), rank, 2, limbs=limbs)
    return cells.player_messages(cells.sketch(edges, spec), spec).agg(F.count(F.lit(1)).alias("players"))


@query("protocol_reconstruct_w07", _THIN)
def protocol_reconstruct(spark, sf):
    """The referee sees messages only; d is doubled until the residual is zero."""
    edges, vertices, rank, limbs = graph("w07", spark, sf)
    n, d = vertices.count(), 3
    while True:
        found, whole = protocol.simulate_protocol(edges, vertices, Spec(n, rank, d + 1, limbs=limbs), lambda own, d=d: light.reconstruct_local(own, d))
        if whole:
            return _pair_rows(spark, found)
        d *= 2


@query("sketch_costs")
def sketch_costs(spark, sf):
    """Measured cells and longest message beside the bound on emitted rows, for some graphs and copies."""
    rows = []
    for name, copies in (("w07", 1), ("w07", 4), ("w06", 1), ("w06", 4), ("w04", 1)):
        edges, vertices, rank, limbs = graph(name, spark, sf)
        spec = Spec(vertices.count(), rank, copies, limbs=limbs)
        own = cells.sketch(edges, spec).persist()
        n = own.count()
        rows.append((name, copies, n, n * len(spec.values), cells.max_message_bits(own, spec), explain_cost(spec, edges.count())["rows"], lower_bound_bits("removal", spec.n, copies)))
        own.unpersist()
    return frame(spark, rows, "graph string, copies int, cells long, measurements long, max_message_bits long, emitted_rows long, lower_bound_bits long")


@query("sampler_failures_w06")
def sampler_failures(spark, sf):
    edges, vertices, rank, limbs = graph("w06", spark, sf)
    rows = []
    for reps in (1, 2, 4):
        spec = Spec(vertices.count(), rank, 1, reps=reps, limbs=limbs)
        labels = vertices.select(F.lit(0).alias("copy"), "vid", F.col("vid").alias("comp"))
        r = sampler.sampler_failure_rate(cells.aggregate_by_label(cells.sketch(edges, spec), labels, spec), spec).first()
        rows.append((reps, r["groups"], r["failed"]))
    return frame(spark, rows, "reps int, groups long, failed long")


@query("reuse_ablation_w06")
def reuse_ablation(spark, sf):
    """Failures over seeds of a skeleton from independent sketches, and of the invalid one that reuses a single sketch."""
    edges, vertices, rank, limbs = graph("w06", spark, sf)
    own, n, k = listed(edges), vertices.count(), 6
    degree = {v: sum(v in e for e in own) for v in ids(vertices)}
    vids = np.array(sorted(degree))

    def bad(reuse):
        wrong = 0
        for seed in range(10):
            sk = local.LocalSketch.of_edges(own, vids, Spec(n, rank, k, seed=seed, rounds=5, limbs=limbs))
            try:
                kept = [e for layer in skeleton.k_skeleton_local(sk, list(range(k)), reuse) for e in layer]
                wrong += any(sum(v in e for e in kept) < min(k, d) for v, d in degree.items())
            except local.DecodeError:
                wrong += 1
        return wrong

    return frame(spark, [("independent", 10, bad(False)), ("reused", 10, bad(True))], "sketches string, seeds int, failures int")


@query("removal_ablation_w07")
def removal_ablation(spark, sf):
    """Certificate size and answers over all single and double removals as the number of samples falls."""
    edges, vertices, *_ = graph("w07", spark, sf)
    own, vids = listed(edges), ids(vertices)
    sets = [[v] for v in vids] + [[u, v] for i, u in enumerate(vids) for v in vids[i + 1 :]]
    rows = []
    for factor in (1.0, 0.25, 0.0625, 0.03):
        spec = vertexconn.removal_spec(len(vids), 2, factor=factor)
        found = vertexconn.removal_certificate(vertexconn.removal_sketch(edges, spec, 2), vertices, spec)
        got = metrics.removal_accuracy(found, own, vids, sets)
        stats = vertexconn.sample_stats(np.array(vids), spec, 2, vids[:2])
        rows.append((spec.copies, len(found), got["right"], got["false_alarm"], got["missed"], stats["mean_vertices"], stats["avoiding"]))
    return frame(spark, rows, "samples int, certificate int, right int, false_alarm int, missed int, mean_vertices double, avoiding int")


@query("parity_sketch_w06", f"with e as ({_TRADE}) select count(*) as vertices, true as found_are_edges from (select a from e union select b from e)")
def parity_sketch(spark, sf):
    """Exclusive-or cells, for plain graphs only: every pair decoded at a single vertex is an edge."""
    edges, vertices, *_ = graph("w06", spark, sf)
    spec = Spec(vertices.count(), 2)
    labels = vertices.select(F.lit(0).alias("copy"), "vid", F.col("vid").alias("comp"))
    found = cells.parity_decode(cells.parity_sketch(edges, spec), labels).persist()
    wrong = found.join(edges, "members", "left_anti").isEmpty()
    return found.agg(F.countDistinct("comp").alias("vertices")).withColumn("found_are_edges", F.lit(wrong))


# ---- trees, certificates, gadgets ---------------------------------------------------------------------------------------


@query("bfs_depth_w02", "select 0 as depth, 1 as vertices union all select 1, count(*) from nation where n_regionkey = 0 union all select 2, count(*) from (select s_nationkey as k from supplier union all select c_nationkey from customer) join nation on k = n_nationkey where n_regionkey = 0")
def bfs_depth(spark, sf):
    edges, *_ = graph("w02", spark, sf)
    root = frame(spark, [(0,)], "k long").select(vertex(F.col("k"), "region")).first()[0]
    return baselines.bfs_tree(edges, root).groupBy("depth").agg(F.count(F.lit(1)).alias("vertices"))


@query("scan_first_tree_size", f"with e as ({_TRADE}) select count(*) - 1 as edges from (select a from e union select b from e)")
def scan_first_tree_size(spark, sf):
    edges, vertices, *_ = graph("w06", spark, sf)
    return baselines.scan_first_tree(edges, ids(vertices)[0]).agg(F.count(F.lit(1)).alias("edges"))


@query("scan_first_certificate_w06")
def scan_first_certificate(spark, sf):
    """Offline certificate by scan-first forests beside the sketch's certificate: sizes and connectivity up to k."""
    edges, vertices, *_ = graph("w06", spark, sf)
    own, vids, rows = listed(edges), ids(vertices), []
    for k in (2, 3):
        found = baselines.scan_first_certificate(own, k, vids)
        spec = vertexconn.removal_spec(len(vids), k, factor=0.25)
        other = vertexconn.removal_certificate(vertexconn.removal_sketch(edges, spec, k), vertices, spec)
        rows += [("scan_first", k, len(found), cuts.vertex_connectivity(found, vids, k)), ("samples", k, len(other), cuts.vertex_connectivity(other, vids, k))]
    return frame(spark, rows, "method string, k int, edges int, connectivity int")


_BITS = "select cast(i as integer) as i, cast(j as integer) as j, coalesce(n, 0) % 2 = 1 as bit from range({0}) a(i) cross join range({1}) b(j) left join (select o_orderkey % {0} as x, o_custkey % {1} as y, count(*) as n from orders group by 1, 2) on x = i and y = j"


def _bits(spark, sf: str, rows: int, columns: int) -> dict:
    """A bit for each pair of remainders: whether the number of orders with these of order and customer is odd."""
    at = [F.pmod(F.col(c), F.lit(m)).cast("int").alias(n) for c, m, n in (("o_orderkey", rows, "i"), ("o_custkey", columns, "j"))]
    odd = {(r["i"], r["j"]): r["count"] % 2 for r in W.table(spark, sf, "orders").groupBy(*at).count().filter("i is not null and j is not null").collect()}
    return {(i, j): odd.get((i, j), 0) for i in range(rows) for j in range(columns)}


@query("gadget_removal", _BITS.format(3, 6))
def gadget_removal(spark, sf):
    """Every bit is read back from the answer to a removal query on the sketch's certificate."""
    bits, rows = _bits(spark, sf, 3, 6), []
    for i in range(3):
        for j in range(6):
            edges, vertices, gone = gadgets.removal_instance(bits, i, j, 2, 6)
            vids = np.array(sorted(vertices))
            spec = vertexconn.removal_spec(len(vids), 2, seed=7)
            own = local.LocalSketch(spec, vids, [np.zeros(0, np.int64)] * 5, np.zeros((0, len(spec.values)), np.int64))
            kept = np.stack([vertexconn.hashing.kept_vertex_np(vids, s, spec.seed, 2) for s in range(spec.copies)])
            at = {int(v): x for x, v in enumerate(vids)}
            copies = [np.flatnonzero(kept[:, at[a]] & kept[:, at[b]]) for a, b in edges]
            forest, _, _ = own.plus(edges, None, copies).spanning()
            found = sorted({e for es in forest.values() for e in es})
            rows.append((i, j, not vertexconn.disconnects(found, vertices, gone, 2)))
    return frame(spark, rows, "i int, j int, bit boolean")


@query("gadget_scan_first", _BITS.format(4, 4))
def gadget_scan_first(spark, sf):
    bits, rows = _bits(spark, sf, 4, 4), []
    for i in range(4):
        edges, name = gadgets.scan_first_instance(bits, 4, i)
        tree = baselines.scan_first_tree_local(edges, min(min(e) for e in edges))
        rows += [(i, j, gadgets.read_bit(tree, name, i, j)) for j in range(4)]
    return frame(spark, rows, "i int, j int, bit boolean")


__all__ = ["QUERIES", "ORACLES", "cut_by_incidence"]
