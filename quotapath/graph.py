"""Weighted graphs as edge tables, validated and symmetrised."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


class InvalidGraph(ValueError):
    pass


def validate_edges(edges: DataFrame, integer: bool = True) -> None:
    """Raise if a weight is negative, null or (``integer``) fractional, or an id is null: one pass."""
    bad = edges.agg(
        F.coalesce(F.sum((F.col("src").isNull() | F.col("dst").isNull()).cast("long")), F.lit(0)).alias("null ids"),
        F.coalesce(F.sum(F.col("w").isNull().cast("long")), F.lit(0)).alias("null weights"),
        F.coalesce(F.sum((F.col("w") < 0).cast("long")), F.lit(0)).alias("negative weights"),
        F.coalesce(F.sum((F.col("w") != F.floor("w")).cast("long")) if integer else F.lit(0), F.lit(0)).alias("fractional weights"),
    ).first()
    found = {k: v for k, v in bad.asDict().items() if v}
    if found:
        raise InvalidGraph(", ".join(f"{v} {k}" for k, v in found.items()))


def quantize_weights(edges: DataFrame, scale: int) -> DataFrame:
    """Fractional or decimal weights to integers: round(w * scale)."""
    return edges.withColumn("w", F.round(F.col("w") * scale).cast("long"))


def _both_ways(one: DataFrame) -> DataFrame:
    """Each edge in both directions from one row: no second pass over the input."""
    both = one.select(F.explode(F.array(F.struct("src", "dst", "w"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))).alias("e"))
    return both.select("e.*")


#: Ids whose counts a task gathers before it passes them on.
COUNTED_IDS = 1 << 24


def _tally(n: int):
    """mapInArrow: columns of ids -> how often each comes up, as rows of arrays dealt by the id into ``n`` parts."""

    def told(held: list[np.ndarray]) -> pa.RecordBatch:
        ids, counts = np.unique(np.concatenate(held), return_counts=True)
        part = ((ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(33)) % np.uint64(n)
        order = np.argsort(part, kind="stable")
        ids, counts, cut = ids[order], counts[order], np.searchsorted(part[order], np.arange(n + 1))
        rows = [(p, ids[a:b].tobytes(), counts[a:b].tobytes()) for p, (a, b) in enumerate(zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True)) if b > a]
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), (pa.int32(), pa.binary(), pa.binary()), strict=True)], names=["part", "ids", "counts"])

    def run(batches):
        held, size = [], 0
        for b in batches:
            # Copied, as Spark takes the batch's memory back.
            held += [c.drop_null().to_numpy(zero_copy_only=False).astype(np.int64) for c in b.columns if len(c)]
            size += b.num_rows * b.num_columns
            if size >= COUNTED_IDS:
                yield told(held)
                held, size = [], 0
        if held:
            yield told(held)

    return run


def _most(key: tuple[pa.Scalar, ...], t: pa.Table) -> pa.Table:
    """The tallies of one part -> its id that comes up most often, the least of equal ones."""
    ids, counts = (np.concatenate([np.frombuffer(x, np.int64) for x in t.column(c).to_pylist()]) for c in ("ids", "counts"))
    order = np.argsort(ids, kind="stable")
    ids, counts = ids[order], counts[order]
    head = np.flatnonzero(np.append(True, ids[1:] != ids[:-1]))
    total = np.add.reduceat(counts, head)
    at = int(total.argmax())
    return pa.table({"id": pa.array([ids[head[at]]], pa.int64()), "degree": pa.array([total[at]], pa.int64())})


@dataclass
class WeightedGraph:
    """``edges(src, dst, w)``: every undirected edge once in each direction.  ``directed``: as given."""

    edges: DataFrame
    directed: bool = False
    extra_vertices: DataFrame | None = None
    name: str = "graph"
    _kept: DataFrame | None = field(default=None, repr=False)
    #: Rows of ``edges``, where they are a written table, which is as cheap to read as a cached one.
    edge_count: int | None = None
    #: Of an undirected graph: each edge once, ``src < dst``, where the graph was made from such rows.
    one: DataFrame | None = field(default=None, repr=False)

    @classmethod
    def from_edges(cls, edges: DataFrame, directed: bool = False, parallel: str = "min", validate: bool = True, vertices: DataFrame | None = None, name: str = "graph", integer: bool = True, weigh=None) -> WeightedGraph:
        """Drop self-loops, keep the lightest (``parallel``: min, max or sum) of parallel edges, symmetrise.

        ``weigh``: instead of a column ``w``, the weight of an edge ``(src, dst)``, src < dst, which parallel edges share.
        """
        if weigh is not None:  # parallel edges go before they are weighed
            pairs = edges.where("src <> dst").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct()
            one = pairs.withColumn("w", weigh)
            return cls(_both_ways(one), False, vertices, name, one=one)
        edges = edges.select("src", "dst", "w")
        if validate:
            validate_edges(edges, integer)
        pick = {"min": F.min, "max": F.max, "sum": F.sum}[parallel]("w").alias("w")
        edges = edges.where("src <> dst")
        if directed:
            return cls(edges.groupBy("src", "dst").agg(pick), True, vertices, name)
        one = edges.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "w").groupBy("src", "dst").agg(pick)
        return cls(_both_ways(one), False, vertices, name, one=one)

    @property
    def spark(self) -> SparkSession:
        return self.edges.sparkSession

    @property
    def undirected(self) -> DataFrame:
        """Every undirected edge once, ``src < dst``."""
        if self.directed:
            return self.edges
        return self.edges.where("src < dst") if self.one is None else self.one

    @property
    def vertices(self) -> DataFrame:
        found = self.edges.select(F.col("src").alias("id"))
        if self.directed:
            found = found.union(self.edges.select(F.col("dst").alias("id")))
        if self.extra_vertices is not None:
            found = found.union(self.extra_vertices.select("id"))
        return found.distinct()

    def has(self, vertex: int) -> bool:
        """Whether the graph has a vertex: its edges are looked through, without all vertices made distinct."""
        ends = self.edges if self.one is None else self.one
        found = ends.where((F.col("src") == vertex) | (F.col("dst") == vertex)).take(1)
        return bool(found) or (self.extra_vertices is not None and bool(self.extra_vertices.where(F.col("id") == vertex).take(1)))

    @property
    def degrees(self) -> DataFrame:
        return self.edges.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("degree"))

    def with_edges(self, edges: DataFrame, name: str | None = None) -> WeightedGraph:
        return WeightedGraph(edges, self.directed, self.extra_vertices, name or self.name)

    def stored(self, stages, check: bool = False) -> WeightedGraph:
        """The same graph as a written table, of an undirected one each edge once; ``check``: weights and ids are validated."""
        table, _ = stages.write(self.edges if self.one is None else self.one, "edges")
        bad = (F.col("src").isNull() | F.col("dst").isNull() | F.col("w").isNull() | (F.col("w") < 0)).cast("long")
        # Read once more: an observation on the way looks at each row outside of compiled code.
        seen = table.agg(F.count(F.lit(1)).alias("n"), *([F.coalesce(F.sum(bad), F.lit(0)).alias("bad")] if check else [])).first().asDict()
        if seen.get("bad"):
            raise InvalidGraph(f"{seen['bad']} edges with null ids or null or negative weights")
        if self.one is None:
            out = self.with_edges(table)
            out.edge_count = seen["n"]
        else:
            out = self.with_edges(_both_ways(table))
            out.one, out.edge_count = table, 2 * seen["n"]
        return out

    def busiest(self) -> int:
        """The vertex of highest degree, the least id of equal ones: the default source."""
        ends = self.edges.select(F.col("src").cast("long").alias("src")) if self.one is None else self.one.select(*(F.col(c).cast("long").alias(c) for c in ("src", "dst")))
        tallies = ends.mapInArrow(_tally(int(self.spark.conf.get("spark.sql.shuffle.partitions"))), "part int, ids binary, counts binary")
        row = tallies.groupBy("part").applyInArrow(_most, "id long, degree long").orderBy(F.desc("degree"), "id").first()
        if row is None:
            raise InvalidGraph("no edges")
        return row["id"]

    def sample_sources(self, n: int, seed: int = 42) -> list[int]:
        """``n`` vertices in the order of md5(seed, id): the same in every engine."""
        key = F.md5(F.concat(F.lit(f"{seed}-"), F.col("id").cast("string")))
        return [r["id"] for r in self.vertices.orderBy(key, "id").limit(n).collect()]

    def register_views(self, prefix: str = "") -> None:
        self.edges.createOrReplaceTempView(f"{prefix}edges")
        self.degrees.createOrReplaceTempView(f"{prefix}degrees")
