"""Layout: disjoint parts with about equally many edges; hubs are split into copies."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.ids import running
from ..graph import WeightedGraph
from ..plans.stages import Stages, small


@dataclass
class Layout:
    """``owners(id, part, degree)`` and ``edges(src, dst, w, part, dst_part)``; ``copies(id, copy, part)`` of hubs, if
    they are split."""

    graph: WeightedGraph
    owners: DataFrame
    edges: DataFrame
    parts: int
    copies: DataFrame | None = None


def _sized(graph: WeightedGraph) -> DataFrame:
    return graph.vertices.join(graph.degrees, "id", "left").select("id", F.coalesce("degree", F.lit(0)).cast("long").alias("degree"))


def _hashed(sized: DataFrame, parts: int) -> DataFrame:
    return sized.select("id", F.pmod(F.xxhash64("id"), F.lit(parts)).cast("int").alias("part"), "degree")


def _chunked(sized: DataFrame, parts: int, key) -> DataFrame:
    """Consecutive chunks of the vertices in the order of ``key``, cut where a share of the edges is full."""
    v = sized.withColumn("_key", key)
    v = v.withColumn("_size", F.greatest("degree", F.lit(1).cast("long")))
    summed = running(v, ["_key", "id"], "_size", "_upto")
    total = v.agg(F.sum("_size")).first()[0] or 1
    return summed.select("id", F.least(F.floor((F.col("_upto") - F.col("_size")) * parts / total), F.lit(parts - 1)).cast("int").alias("part"), "degree")


def split_hubs(graph: WeightedGraph, threshold: int, parts: int, owners: DataFrame | None = None, affinity: bool = False) -> tuple[WeightedGraph, DataFrame]:
    """Split vertices of more than ``threshold`` edges: ``parts`` copies share the edges, the vertex keeps
    one edge of weight 0 to each copy.  Gives the new graph and ``hubs(id, copy, part)``.

    Copy k of a hub has the id least - (rank of hub * parts + k + 1), where least is the least id of
    the graph or 0, so copies have ids that no vertex has; it lives on part k.  ``affinity``
    (with ``owners``): an edge goes to the copy on the part of its other end.
    """
    if graph.directed:
        raise ValueError("splitting is for undirected graphs")
    hubs = graph.degrees.where(F.col("degree") > threshold)
    ranks = running(hubs.select("id", F.lit(1).cast("long").alias("_one")), ["id"], "_one", "_rank").select("id", (F.col("_rank") - 1).alias("_rank"))
    stages = Stages(graph.spark, "hubs")
    ranks = small(stages.write(ranks, "ranks")[0])
    least = min(0, graph.edges.agg(F.least(F.min("src"), F.min("dst"))).first()[0] or 0)
    if least < -(1 << 62):
        raise ValueError("ids below -2^62 leave no room for copies")
    copy_id = lambda rank, k: F.lit(least) - (rank * parts + k + 1)

    e = graph.undirected
    if affinity and owners is not None:
        home = owners.select(F.col("id").alias("_v"), F.col("part").alias("_p"))
        e = e.join(home.withColumnsRenamed({"_v": "src", "_p": "_ps"}), "src").join(home.withColumnsRenamed({"_v": "dst", "_p": "_pd"}), "dst")
        ks, kd = F.col("_pd"), F.col("_ps")
    else:
        # An edge's other end deals it out: each copy gets its share of the edges.
        ks, kd = F.pmod(F.xxhash64("dst"), F.lit(parts)), F.pmod(F.xxhash64("src"), F.lit(parts))
    for end, k in (("src", ks), ("dst", kd)):
        r = ranks.select(F.col("id").alias(f"_{end}"), F.col("_rank").alias(f"_r{end}"))
        e = e.withColumn(f"_k{end}", k)
        e = e.join(r, F.col(end) == F.col(f"_{end}"), "left")
    moved = e.select(
        F.coalesce(copy_id(F.col("_rsrc"), F.col("_ksrc")), "src").alias("src"),
        F.coalesce(copy_id(F.col("_rdst"), F.col("_kdst")), "dst").alias("dst"),
        "w",
    )
    copies = ranks.select("id", "_rank", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("part")).select("id", copy_id(F.col("_rank"), F.col("part")).cast("long").alias("copy"), "part")
    star = copies.select(F.col("id").alias("src"), F.col("copy").alias("dst"), F.lit(0).cast(graph.edges.schema["w"].dataType).alias("w"))
    new = WeightedGraph.from_edges(moved.union(star), validate=False, vertices=graph.vertices, name=graph.name)
    return new.stored(stages), stages.write(copies, "copies")[0]


def build(graph: WeightedGraph, parts: int, strategy: str = "permuted", split_threshold: int | None = None, affinity: bool = False, seed: int = 42) -> Layout:
    """``strategy``: permuted (random order, edge-balanced chunks), block (id order) or hash."""
    if parts < 1:
        raise ValueError("at least one part")
    stages = Stages(graph.spark, "layout")
    copies = None
    if split_threshold is not None:
        owners = _hashed(_sized(graph), parts) if affinity else None
        graph, copies = split_hubs(graph, split_threshold, parts, owners, affinity)
    sized = _sized(graph)
    if copies is not None:  # they have their places; the others share out what is left, which is as much on each part
        home = copies.select(F.col("copy").alias("id"), "part")
        placed, sized = sized.join(home, "id").select("id", "part", "degree"), sized.join(home, "id", "left_anti")
    if strategy == "hash":
        owners = _hashed(sized, parts)
    elif strategy in ("permuted", "block"):
        owners = _chunked(sized, parts, F.md5(F.concat(F.lit(f"{seed}-"), F.col("id").cast("string"))) if strategy == "permuted" else F.lit(0))
    else:
        raise ValueError(f"unknown strategy {strategy}")
    if copies is not None:
        owners = owners.unionByName(placed)
    owners = stages.write(owners, "owners")[0]
    a = owners.select(F.col("id").alias("src"), "part")
    b = owners.select(F.col("id").alias("dst"), F.col("part").alias("dst_part"))
    edges = graph.edges.join(a, "src").join(b, "dst").select("src", "dst", "w", "part", "dst_part")
    return Layout(graph, owners, stages.write(edges, "edges")[0], parts, copies)


def boundary(layout: Layout) -> DataFrame:
    """Vertices with a neighbour on another part, and how many edges go there."""
    return layout.edges.where("part <> dst_part").groupBy("part", F.col("src").alias("id")).agg(F.count("*").alias("remote_degree"))


def balance(layout: Layout) -> DataFrame:
    """Vertices and edges of each part."""
    e = layout.edges.groupBy("part").agg(F.count("*").alias("edges"), F.sum((F.col("part") != F.col("dst_part")).cast("long")).alias("remote_edges"))
    v = layout.owners.groupBy("part").agg(F.count("*").alias("vertices"))
    return v.join(e, "part", "left").select("part", "vertices", F.coalesce("edges", F.lit(0)).alias("edges"), F.coalesce("remote_edges", F.lit(0)).alias("remote_edges"))
