"""Registered queries: builders, methods, parameters, measures, trees and the operators around them.

``QUERIES``: name -> function of (spark, sf_dir).  ``ORACLE_SQL``: the same rows in DuckDB SQL.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import workloads
from .functions import weights
from .graph import WeightedGraph
from .operators import apps, baselines, check, extract, layout, metrics, prune, quota, relational, repair, reports
from .operators import tree as trees
from .plans import pipeline
from .plans.stages import Stages, at_once
from .sources.tables import table
from .streaming import incremental

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}


def _query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLE_SQL[name] = sql
        return f

    return add


def _graph(spark: SparkSession, sf_dir: str, name: str) -> WeightedGraph:
    """The graph as a written table: it is read many times."""
    return workloads.graph(spark, sf_dir, name).stored(Stages(spark, name), check=True)


def _und(name: str) -> str:
    return f"und AS MATERIALIZED ({workloads.EDGE_SQL[name]})"


def _both(und: str = "und", edges: str = "edges") -> str:
    return f"{edges} AS MATERIALIZED (SELECT a AS src, b AS dst, w FROM {und} UNION ALL SELECT b, a, w FROM {und})"


def _distances(edges: str = "edges", source: str | None = None, name: str = "sp", weight: str = "e.w") -> str:
    """Keyed recursion: the best distance of each vertex, improved until nothing improves."""
    return f"""{name}(id, dist) USING KEY (id) AS (
      SELECT CAST(s AS BIGINT), CAST(0 AS BIGINT) FROM (SELECT {source or workloads.source_sql(edges)} AS s)
      UNION
      SELECT e.dst, CAST(min({name}.dist + {weight}) AS BIGINT) FROM {name} JOIN {edges} e ON e.src = {name}.id LEFT JOIN recurring.{name} r ON r.id = e.dst
      WHERE r.dist IS NULL OR {name}.dist + {weight} < r.dist GROUP BY e.dst)"""


def _with(graph: str, *parts: str, last: str) -> str:
    return f"WITH RECURSIVE {_und(graph)}, {_both()}, {', '.join(parts)} {last}" if parts else f"WITH {_und(graph)}, {_both()} {last}"


def sssp_sql(graph: str, source: str | None = None) -> str:
    return _with(graph, _distances(source=source), last="SELECT id, dist FROM sp")


#: Distances and hops in one number, as the tree operator has them.
_KEYED = _distances(name="kp", weight="(e.w * 1048576 + 1)")
_TREE = """tree AS MATERIALIZED (SELECT k.id, k.dist // 1048576 AS dist, CAST(k.dist % 1048576 AS INTEGER) AS hops,
  (SELECT min(e.src) FROM edges e JOIN kp p ON p.id = e.src WHERE e.dst = k.id AND k.dist = p.dist + e.w * 1048576 + 1) AS parent FROM kp k)"""
_TREE_JOINED = """tree AS MATERIALIZED (SELECT k.id, k.dist // 1048576 AS dist, CAST(k.dist % 1048576 AS INTEGER) AS hops, t.parent FROM kp k LEFT JOIN (
  SELECT e.dst AS id, min(e.src) AS parent FROM edges e JOIN kp p ON p.id = e.src JOIN kp c ON c.id = e.dst WHERE c.dist = p.dist + e.w * 1048576 + 1 GROUP BY 1) t ON t.id = k.id)"""


def _tree_sql(graph: str, *parts: str, last: str) -> str:
    return _with(graph, _KEYED, _TREE_JOINED, *parts, last=last)


# Builders.

#: Generated graphs are drawn over given tables where a query only looks at their edges.
_OVER_TABLES = {"toy": "sixths", "rmat1": "drawn1", "rmat2": "drawn2"}

for _name in workloads.BUILDERS:
    if _name in _OVER_TABLES.values():
        continue

    def _edges(spark, sf_dir, name=_OVER_TABLES.get(_name, _name)):
        return workloads.graph(spark, sf_dir, name).undirected.select(F.col("src").alias("a"), F.col("dst").alias("b"), "w")

    _query(f"{_name}_edges" if _name.startswith("rmat") else f"edges_{_name}", workloads.EDGE_SQL.get(_OVER_TABLES.get(_name, _name)))(_edges)


@_query("degree_stats", _with("custpart", last="SELECT src AS id, count(*) AS degree FROM edges GROUP BY 1"))
def degree_stats(spark, sf_dir):
    return workloads.graph(spark, sf_dir, "custpart").degrees


@_query("weights_uniform", f"SELECT a, b, {workloads._MD5} % 256 + 1 AS w FROM ({workloads.EDGE_SQL['partattr']})")
def weights_uniform(spark, sf_dir):
    return workloads.graph(spark, sf_dir, "partattr").undirected.select(F.col("src").alias("a"), F.col("dst").alias("b"), weights.uniform().alias("w"))


@_query("weights_loguniform", f"SELECT a, b, CAST(pow(2, h % 8) AS BIGINT) + (h // 8) % CAST(pow(2, h % 8) AS BIGINT) AS w FROM (SELECT a, b, {workloads._MD5} AS h FROM ({workloads.EDGE_SQL['partattr']}))")
def weights_loguniform(spark, sf_dir):
    return workloads.graph(spark, sf_dir, "partattr").undirected.select(F.col("src").alias("a"), F.col("dst").alias("b"), weights.log_uniform().alias("w"))


# Methods on graphs: all of a graph have the same oracle.

_SSSP = {
    "custpart": ["quota", "quota_relational", "quota_heap", "quota_split", "delta", "delta_noheavy", "chaotic", "bellman_ford", "dijkstra_local", "quota_extract", "delta_extract", "quota_pruned", "delta_pruned", "quota_prune_extract"],
    "worddoc": ["quota", "quota_split", "delta", "chaotic", "quota_extract", "dijkstra_local"],
    "copurchase": ["quota", "delta", "chaotic", "dijkstra_local"],
    "timeline": ["quota", "quota_block", "delta", "chaotic", "quota_extract", "quota_pruned", "dijkstra_local"],
    "rmat1": ["quota", "delta", "chaotic", "quota_pruned", "quota_extract", "dijkstra_local"],
    "rmat2": ["quota", "delta", "quota_pruned", "quota_extract", "delta_extract", "dijkstra_local"],
    "geo": ["quota_split", "chaotic"],
    "topics": ["quota", "delta"],
    "weblinks": ["quota", "delta_adaptive"],
    "partattr": ["quota_split", "delta"],
    "dialog": ["quota", "dijkstra_waves"],
    "leak": ["chaotic"],
    "toy": ["quota", "delta3", "chaotic", "dijkstra_waves", "bellman_ford"],
}

#: Tuned on one source each: small quotas and wide buckets where the diameter is long, a large quota where hubs are.
_QUOTAS = {"timeline": 1 << 7, "custpart": 1 << 10, "rmat1": 1 << 10, "rmat2": 1 << 10, "worddoc": 1 << 15}
_DELTAS = {"copurchase": 100, "timeline": 512}

_METHODS = {
    "quota": lambda g, s: quota.sssp(g, s, quota=_QUOTAS.get(g.name, quota.DEFAULT_QUOTA)),
    "quota_block": lambda g, s: quota.sssp(g, s, quota=_QUOTAS[g.name], strategy="block"),
    "quota_relational": lambda g, s: quota.sssp(g, s, kernel="relational", quota=1 << 14),
    "quota_heap": lambda g, s: quota.sssp(g, s, queue="heap"),
    "quota_split": lambda g, s: quota.sssp(g, s, quota=1 << 15, split_threshold=60),
    "delta": lambda g, s: baselines.delta_stepping(g, s, _DELTAS.get(g.name, 64)),
    "delta3": lambda g, s: baselines.delta_stepping(g, s, 3, heavy_split=False),
    "delta_noheavy": lambda g, s: baselines.delta_stepping(g, s, 64, heavy_split=False),
    "delta_adaptive": lambda g, s: baselines.delta_stepping(g, s, 64, schedule=[(0, 32), (128, 256)]),
    "chaotic": baselines.chaotic,
    "bellman_ford": lambda g, s: baselines.bellman_ford(g, s, early_stop=True),
    "dijkstra_waves": baselines.dijkstra_waves,
    "dijkstra_local": baselines.dijkstra_local,
    "quota_extract": lambda g, s: extract.sssp(g, s, 48, quota=_QUOTAS.get(g.name, quota.DEFAULT_QUOTA), prepared=extract.prepare(g, 48, parts=8)),
    "delta_extract": lambda g, s: extract.sssp(g, s, 48, "delta", delta=64),
    "quota_pruned": lambda g, s: quota.sssp(prune.run(g, s).graph, s, quota=_QUOTAS.get(g.name, quota.DEFAULT_QUOTA)),
    "delta_pruned": lambda g, s: baselines.delta_stepping(prune.run(g, s).graph, s, 64),
    "quota_prune_extract": lambda g, s: extract.sssp(prune.run(g, s).graph, s, 48),
}

for _name, _wanted in _SSSP.items():
    for _method in _wanted:

        def _sssp(spark, sf_dir, name=_name, method=_method):
            g = _graph(spark, sf_dir, name)
            return _METHODS[method](g, 0 if name == "toy" else g.busiest()).dist.select("id", F.col("dist").cast("long").alias("dist"))

        _query(f"toy_{_method}" if _name == "toy" else f"sssp_{_name}_{_method}", sssp_sql(_name, "0" if _name == "toy" else None))(_sssp)


@_query("sssp_unreachable_geo", _with("geo", _distances(), last="SELECT v.id, sp.dist FROM (SELECT DISTINCT src AS id FROM edges) v LEFT JOIN sp USING (id)"))
def sssp_unreachable_geo(spark, sf_dir):
    g = _graph(spark, sf_dir, "geo")
    return quota.sssp(g, g.busiest()).with_unreached().select("id", "dist")


@_query("sssp_float_knn")
def sssp_float_knn(spark, sf_dir):
    """Fractional weights: the heap queue.  Every vector is asked for its neighbours."""
    raw = workloads.knn(spark, sf_dir, fractional=True, every=1)
    g = WeightedGraph.from_edges(raw, validate=False).stored(Stages(spark, "knn"))
    return quota.sssp(g, g.busiest(), queue="heap").dist.select("id", F.round("dist", 6).alias("dist"))


_DIRECTED = f"WITH RECURSIVE edges AS MATERIALIZED (SELECT a AS src, b AS dst, w FROM ({workloads.EDGE_SQL['custpart']}) WHERE a < b AND (a + b) % 3 < 2 UNION ALL SELECT b, a, w FROM ({workloads.EDGE_SQL['custpart']}) WHERE (a + b) % 3 > 0), {_distances()} SELECT id, dist FROM sp"


@_query("sssp_directed_custpart", _DIRECTED)
def sssp_directed_custpart(spark, sf_dir):
    """Two thirds of the edges one way, two thirds the other."""
    u = workloads.graph(spark, sf_dir, "custpart").undirected
    k = F.pmod(F.col("src") + F.col("dst"), F.lit(3))
    raw = u.where(k < 2).union(u.where(k > 0).select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))
    g = WeightedGraph.from_edges(raw, directed=True).stored(Stages(spark, "directed"))
    return quota.sssp(g, g.busiest()).dist.select("id", "dist")


_OUTSIDE = "(SELECT src FROM edges GROUP BY src HAVING min(w) >= 48 ORDER BY count(*), src LIMIT 1)"


@_query("sssp_worddoc_extract_outside", sssp_sql("worddoc", _OUTSIDE))
def sssp_worddoc_extract_outside(spark, sf_dir):
    """A source that has no light edge."""
    g = _graph(spark, sf_dir, "worddoc")
    s = g.edges.groupBy("src").agg(F.min("w").alias("least"), F.count("*").alias("n")).where("least >= 48").orderBy("n", "src").first()["src"]
    return extract.sssp(g, s, 48).dist.select("id", "dist")


_SOURCES = "(SELECT id FROM (SELECT DISTINCT src AS id FROM edges) ORDER BY md5('42-' || id), id LIMIT 10)"


@_query(
    "multi_source_custpart",
    f"""WITH RECURSIVE {_und("custpart")}, {_both()}, sp(source, id, dist) USING KEY (source, id) AS (
      SELECT id, id, CAST(0 AS BIGINT) FROM {_SOURCES}
      UNION
      SELECT sp.source, e.dst, CAST(min(sp.dist + e.w) AS BIGINT) FROM sp JOIN edges e ON e.src = sp.id LEFT JOIN recurring.sp r ON r.source = sp.source AND r.id = e.dst
      WHERE r.dist IS NULL OR sp.dist + e.w < r.dist GROUP BY sp.source, e.dst) SELECT source, id, dist FROM sp""",
)
def multi_source_custpart(spark, sf_dir):
    g = _graph(spark, sf_dir, "custpart")
    return quota.multi(g, g.sample_sources(10), quota=1 << 10).dist.select("source", "id", "dist")


# Parameters.

for _name, _make in {
    "qsr_quota_1": ("toy", lambda g, s: quota.sssp(g, s, quota=1, parts=2)),
    "qsr_quota_max": ("custpart", lambda g, s: quota.sssp(g, s, quota=None)),
    "qsr_cap": ("custpart", lambda g, s: quota.sssp(g, s, quota=1 << 11, send_cap=0.5)),
    "qsr_parts_1": ("custpart", lambda g, s: quota.sssp(g, s, parts=1)),
    "qsr_unordered": ("custpart", lambda g, s: quota.sssp(g, s, quota=None, queue="unordered")),
    "qsr_layout_hash": ("custpart", lambda g, s: quota.sssp(g, s, strategy="hash")),
    "qsr_layout_block": ("custpart", lambda g, s: quota.sssp(g, s, strategy="block")),
    "delta_1": ("toy", lambda g, s: baselines.delta_stepping(g, s, 1)),
    "delta_inf": ("custpart", lambda g, s: baselines.delta_stepping(g, s, None)),
    "repair_no_pull_custpart": ("custpart", lambda g, s: extract.sssp(g, s, 48, pull_test=False)),
}.items():

    def _param(spark, sf_dir, name=_make[0], make=_make[1]):
        g = _graph(spark, sf_dir, name)
        return make(g, 0 if name == "toy" else g.busiest()).dist.select("id", "dist")

    _query(_name, sssp_sql(_make[0], "0" if _make[0] == "toy" else None))(_param)


# Measures.


def _solved(spark, sf_dir, name) -> tuple[WeightedGraph, int, DataFrame]:
    """What is measured are the distances, which all methods agree on: where paths are short they come from the one
    whose supersteps follow their depth and not, as those of a fixed quota do, the number of edges."""
    g = _graph(spark, sf_dir, name)
    s = g.busiest()
    if name == "timeline":  # paths as long as the table
        return g, s, quota.sssp(g, s, quota=_QUOTAS[name]).dist
    return g, s, baselines.chaotic(g, s).dist


for _name in ("custpart", "rmat1", "worddoc"):

    @_query(f"min_work_{_name}", _with(_name, _distances(), last="SELECT CAST(count(*) AS BIGINT) AS min_work, CAST(count(DISTINCT sp.id) AS BIGINT) AS reached FROM sp JOIN edges ON edges.src = sp.id"))
    def _min_work(spark, sf_dir, name=_name):
        g, _, d = _solved(spark, sf_dir, name)
        return d.join(g.degrees, "id").agg(F.sum("degree").alias("min_work"), F.count("*").alias("reached"))

    @_query(
        f"certificate_{_name}",
        _with(
            _name,
            _distances(),
            "e AS MATERIALIZED (SELECT v.id, v.dist = u.dist + edges.w AS tight, v.dist IS NULL OR v.dist > u.dist + edges.w AS bad, edges.dst FROM sp u JOIN edges ON edges.src = u.id LEFT JOIN sp v ON v.id = edges.dst)",
            last="SELECT count(*) AS vertices, (SELECT count(*) FILTER (WHERE tight) FROM e) AS tight, (SELECT count(*) FILTER (WHERE bad) FROM e) AS violated, count(*) FILTER (WHERE dist > 0 AND id NOT IN (SELECT dst FROM e WHERE tight)) AS unexplained FROM sp",
        ),
    )
    def _certificate(spark, sf_dir, name=_name):
        """No edge may lower a distance, and an edge must explain each: counted here and, from its own distances, in SQL."""
        g, _, d = _solved(spark, sf_dir, name)
        return check.counted(g, d).select("vertices", "tight", "violated", "unexplained")

    @_query(f"distinct_distances_{_name}", _with(_name, _distances(), last="SELECT count(DISTINCT dist) AS waves FROM sp"))
    def _waves(spark, sf_dir, name=_name):
        return metrics.distinct_distances(_solved(spark, sf_dir, name)[2])


for _name, _graph_name, _bin in (("degdist_worddoc", "worddoc", 1), ("degdist_custpart", "custpart", 1), ("degdist_timeline512", "timeline", 512), ("degdist_rmat2_delta64", "rmat2", 64)):

    @_query(_name, _with(_graph_name, _distances(), last=f"SELECT sp.dist // {_bin} * {_bin} AS x, count(*) AS y FROM sp JOIN edges ON edges.src = sp.id GROUP BY 1"))
    def _degdist(spark, sf_dir, name=_graph_name, width=_bin):
        g, _, d = _solved(spark, sf_dir, name)
        return metrics.degree_distance(g, d, width)


_MOMENTS = """, y AS (SELECT sp.dist AS x, count(*) AS y FROM sp JOIN edges ON edges.src = sp.id GROUP BY 1), m AS (SELECT sum(y) AS n, sum(x * y) / sum(y) AS mean FROM y),
  c AS (SELECT sum(pow(x - mean, 2) * y) / max(n) AS m2, sum(pow(x - mean, 3) * y) / max(n) AS m3, sum(pow(x - mean, 4) * y) / max(n) AS m4 FROM y, m)
  SELECT round(mean, 4) AS mean, round(sqrt(m2), 4) AS deviation, round(m3 / pow(m2, 1.5), 4) AS skewness, round(m4 / pow(m2, 2) - 3, 4) AS kurtosis FROM c, m"""

for _name in ("worddoc", "rmat2", "timeline"):

    @_query(f"degdist_shape_{_name}", f"WITH RECURSIVE {_und(_name)}, {_both()}, {_distances()}{_MOMENTS}")
    def _shape(spark, sf_dir, name=_name):
        """Peak and tail of the power-law graphs against the road-like one."""
        g, _, d = _solved(spark, sf_dir, name)
        shape = metrics.distribution_shape(metrics.degree_distance(g, d))
        return shape.select(*(F.round(c, 4).alias(c) for c in ("mean", "deviation", "skewness", "kurtosis")))


for _name in ("custpart", "rmat2", "worddoc"):

    @_query(f"cew_{_name}", _with(_name, last="SELECT w AS x, CAST(sum(count(*)) OVER (ORDER BY w) AS BIGINT) AS n FROM und GROUP BY w"))
    def _cew(spark, sf_dir, name=_name):
        return metrics.cew(workloads.graph(spark, sf_dir, name)).select("x", "n")

    _over = _OVER_TABLES.get(_name, _name)

    @_query(f"core_ratio_{_name}", _with(_over, last="SELECT count(*) AS edges, count(*) FILTER (WHERE w < 48) AS light FROM und"))
    def _core(spark, sf_dir, name=_over):
        return metrics.core_ratio(workloads.graph(spark, sf_dir, name), 48)

    @_query(f"degree_skew_{_name}", _with(_over, last="SELECT count(*) AS vertices, max(d) AS max_degree, CAST(sum(d) AS BIGINT) AS endpoints FROM (SELECT count(*) AS d FROM edges GROUP BY src)"))
    def _skew(spark, sf_dir, name=_over):
        return metrics.degree_skew(workloads.graph(spark, sf_dir, name)).select("vertices", "max_degree", F.round(F.col("mean_degree") * F.col("vertices")).cast("long").alias("endpoints"))


_TIGHT = "tight AS MATERIALIZED (SELECT e.src, e.dst, e.w FROM edges e JOIN tree u ON u.id = e.src JOIN tree v ON v.id = e.dst WHERE v.dist = u.dist + e.w AND v.hops = u.hops + 1)"
_HE = f"""heavy(id, he) USING KEY (id) AS (
  SELECT id, CAST(0 AS BIGINT) FROM tree WHERE hops = 0 UNION
  SELECT t.dst, min(greatest(h.he, t.w)) FROM heavy h JOIN tight t ON t.src = h.id LEFT JOIN recurring.heavy r ON r.id = t.dst WHERE r.he IS NULL OR greatest(h.he, t.w) < r.he GROUP BY t.dst)"""

for _name in ("rmat2", "custpart", "timeline"):

    @_query(f"he_{_name}", _tree_sql(_name, _TIGHT, _HE, last="SELECT h.id, CASE WHEN tree.hops = 0 THEN NULL ELSE he END AS he FROM heavy h JOIN tree USING (id)"))
    def _he(spark, sf_dir, name=_name):
        g = _graph(spark, sf_dir, name)
        return trees.heaviest_edge(g, trees.build(g, g.busiest()))

    @_query(f"che_{_name}", _tree_sql(_name, _TIGHT, _HE, last="SELECT he AS x, CAST(sum(count(*)) OVER (ORDER BY he) AS BIGINT) AS n FROM heavy JOIN tree USING (id) WHERE tree.hops > 0 GROUP BY he"))
    def _che(spark, sf_dir, name=_name):
        g = _graph(spark, sf_dir, name)
        return metrics.che(g, trees.build(g, g.busiest())).select("x", "n")

    if _name == "timeline":  # its source has no light edge
        continue
    _light = "light AS MATERIALIZED (SELECT * FROM edges WHERE w < 48)"

    @_query(f"phase_one_coverage_{_name}", _with(_name, _light, _distances(), _distances("light", workloads.source_sql(), "lp"), last="SELECT count(*) AS vertices, count(*) FILTER (WHERE lp.dist = sp.dist) AS final FROM sp LEFT JOIN lp USING (id)"))
    def _coverage(spark, sf_dir, name=_name):
        g, s, d = _solved(spark, sf_dir, name)
        light, _ = extract.core(g, 48)
        return metrics.phase_one_coverage(extract.phase_one(g, light, s).dist, d)


def _pull_sql(graph: str, und: str | None, threshold: int) -> str:
    und = und or workloads.EDGE_SQL[graph]
    return f"WITH RECURSIVE und AS MATERIALIZED ({und}), {_both()}, {_distances()} SELECT count(*) AS edges, count(*) FILTER (WHERE sp.dist IS NULL OR sp.dist > e.w) AS passed FROM edges e LEFT JOIN sp ON sp.id = e.dst WHERE e.w >= {threshold}"


for _name, _graph_name, _range in (("pull_rate_custpart", "custpart", 256), ("pull_rate_rmat2", "rmat2", 256), ("pull_rate_c16", "custpart", 16), ("pull_rate_c4096", "custpart", 4096)):
    _scaled = None if _range == 256 else f"SELECT a, b, {workloads._MD5} % {_range} + 1 AS w FROM ({workloads.EDGE_SQL[_graph_name]})"

    @_query(_name, _pull_sql(_graph_name, _scaled, 48 * _range // 256))
    def _pull(spark, sf_dir, name=_graph_name, high=_range):
        """How many remainder edges pass the pull test, for several ranges of weights."""
        g = workloads.graph(spark, sf_dir, name)
        if high != 256:
            g = g.with_edges(g.edges.withColumn("w", weights.uniform(high=high)))
        g = g.stored(Stages(spark, "pull"))
        d = Stages(spark, "pull").write(quota.sssp(g, g.busiest()).dist, "dist")[0]
        return metrics.pull_rate(extract.core(g, 48 * high // 256)[1], d)


_PRUNE = """anc(id, x, dx) AS (SELECT id, id, dist FROM tree UNION ALL SELECT a.id, p.id, p.dist FROM anc a JOIN tree c ON c.id = a.x JOIN tree p ON p.id = c.parent),
  met AS (SELECT u.a, u.b, u.w, max(p.dx) AS dx FROM und u JOIN anc p ON p.id = u.a JOIN anc q ON q.id = u.b AND q.x = p.x GROUP BY 1, 2, 3),
  useless AS (SELECT m.a, m.b, m.w FROM met m JOIN tree s ON s.id = m.a JOIN tree t ON t.id = m.b WHERE s.dist + t.dist - 2 * m.dx < m.w)"""

for _name, _graph_name, _how in (("pruned_share_custpart", "custpart", "lifting"), ("pruned_share_rmat1", "rmat1", "lifting"), ("pruned_share_rmat2", "rmat2", "paths"), ("prune_descent_rmat1", "rmat1", "descent"), ("prune_paths_custpart", "custpart", "paths"), ("pruned_share_timeline", "timeline", "lifting")):

    @_query(_name, _tree_sql(_graph_name, _PRUNE, last="SELECT a, b, w FROM useless"))
    def _pruned(spark, sf_dir, name=_graph_name, method=_how):
        """Edges that no shortest path uses."""
        g = _graph(spark, sf_dir, name)
        return prune.run(g, g.busiest(), method=method).useless.select(F.col("src").alias("a"), F.col("dst").alias("b"), "w")


for _name in ("custpart", "timeline"):

    @_query(f"prune_root_{_name}", _with(_name, _distances(), last="SELECT a, b, w FROM und JOIN sp s ON s.id = a JOIN sp t ON t.id = b WHERE s.dist + t.dist < w"))
    def _root(spark, sf_dir, name=_name):
        """The test against the source alone; on the road-like graph it finds nothing."""
        g, _, d = _solved(spark, sf_dir, name)
        return prune.root_test(g, d.select("id", "dist")).select(F.col("src").alias("a"), F.col("dst").alias("b"), "w")


@_query("prune_fixpoint_copurchase")
def prune_fixpoint_copurchase(spark, sf_dir):
    """Random sources until three in a row find nothing: found in each round."""
    g = _graph(spark, sf_dir, "copurchase")
    p = prune.run(g, until_stable=True, quiet=3)
    return spark.createDataFrame([(i + 1, n, p.stats["edges"]) for i, n in enumerate(p.stats["found"])], "round int, useless long, edges long")


def _layout_sql(last: str) -> str:
    """The permuted layout in 8 parts: chunks of the vertices in md5 order, cut where an eighth of the edges is full."""
    return _with(
        "custpart",
        last=f""", v AS (SELECT src AS id, count(*) AS degree FROM edges GROUP BY 1),
  s AS (SELECT id, degree, sum(degree) OVER (ORDER BY md5('42-' || id), id) AS upto, sum(degree) OVER () AS total FROM v),
  p AS MATERIALIZED (SELECT id, CAST(least(floor((upto - degree) * 8 / total), 7) AS INTEGER) AS part FROM s) {last}""",
    )


@_query(
    "layout_balance_custpart",
    _layout_sql("SELECT x.part, count(DISTINCT x.id) AS vertices, count(*) AS edges, count(*) FILTER (WHERE x.part <> y.part) AS remote_edges FROM edges JOIN p x ON x.id = src JOIN p y ON y.id = dst GROUP BY 1"),
)
def layout_balance_custpart(spark, sf_dir):
    return layout.balance(layout.build(_graph(spark, sf_dir, "custpart"), 8))


@_query("boundary_custpart", _layout_sql("SELECT x.part, x.id, count(*) AS remote_degree FROM edges JOIN p x ON x.id = src JOIN p y ON y.id = dst WHERE x.part <> y.part GROUP BY 1, 2"))
def boundary_custpart(spark, sf_dir):
    return layout.boundary(layout.build(_graph(spark, sf_dir, "custpart"), 8))


def _traced(spark, sf_dir, name, quota_value=None, delta=64):
    """Graph, tree and the traces of both methods; without a quota, of buckets only."""
    g = _graph(spark, sf_dir, name)
    s = 0 if name == "toy" else g.busiest()
    return g, *at_once(
        spark,
        lambda: trees.build(g, s),
        lambda: quota_value and quota.sssp(g, s, quota=quota_value, parts=8, trace=True),
        lambda: baselines.delta_stepping(g, s, delta, trace=True),
    )


#: Parameters at which both methods need about as many exchanges (FIXTURES.md has the counts).
_MATCHED = {"rmat2": (512, 64), "custpart": (1 << 10, 64), "timeline": (1 << 7, 1 << 11)}

for _name in _MATCHED:

    @_query(f"overhead_distribution_{_name}")
    def _overhead(spark, sf_dir, name=_name):
        """Where the premature relaxations of both methods come from, by the distance of their culprit; heavy edges,
        which buckets relax once, are not among them."""
        _, t, a, b = _traced(spark, sf_dir, name, *_MATCHED[name])
        q = metrics.overhead_distribution(a.metrics.trace.drop("source"), t).withColumn("method", F.lit("quota"))
        return q.union(metrics.overhead_distribution(b.metrics.trace, t).withColumn("method", F.lit("delta")))

    @_query(f"overhead_adds_up_{_name}", _with(_name, _distances(), last="SELECT m AS method, count(*) AS min_work, CAST(0 AS BIGINT) AS unexplained FROM sp JOIN edges ON edges.src = sp.id, (VALUES ('quota'), ('delta')) v(m) GROUP BY 1"))
    def _adds_up(spark, sf_dir, name=_name):
        """Relaxations less the minimum, less what the distribution explains: nothing is left."""
        g, t, a, b = _traced(spark, sf_dir, name, *_MATCHED[name])

        def told(r):
            return metrics.overhead_distribution(r.metrics.trace.drop("source"), t).agg(F.coalesce(F.sum("y"), F.lit(0))).first()[0]

        told_a, told_b, least_a, least_b = at_once(spark, lambda: told(a), lambda: told(b), lambda: metrics.minimum_work(g, a.dist), lambda: metrics.minimum_work(g, b.dist))
        out = [("quota", least_a, a.metrics.relaxations - least_a - told_a), ("delta", least_b, b.metrics.relaxations - least_b - told_b)]
        return spark.createDataFrame(out, "method string, min_work long, unexplained long")


@_query("overhead_phase_rmat2")
def overhead_phase_rmat2(spark, sf_dir):
    _, t, _, b = _traced(spark, sf_dir, "rmat2")
    return metrics.overhead_phase(metrics.overhead_distribution(b.metrics.trace, t), 64)


@_query("culprits_toy", "SELECT * FROM (VALUES (CAST(4 AS BIGINT), CAST(9 AS BIGINT), CAST(3 AS BIGINT), CAST(3 AS BIGINT)), (5, 10, 2, 3)) t(id, d_used, degree, culprit)")
def culprits_toy(spark, sf_dir):
    g = _graph(spark, sf_dir, "toy")
    r = baselines.chaotic(g, 0, trace=True)
    return metrics.culprits(r.metrics.trace, trees.build(g, 0)).select("id", "d_used", "degree", "culprit")


@_query("part_balance_worddoc")
def part_balance_worddoc(spark, sf_dir):
    """Relaxations of each part with and without splitting of hubs."""
    g = _graph(spark, sf_dir, "worddoc")
    source = g.busiest()

    def balance(name, threshold):
        r = quota.sssp(g, source, parts=8, split_threshold=threshold, trace=True)
        return metrics.part_balance(r.metrics.part_stats).withColumn("layout", F.lit(name))

    whole, split = at_once(spark, lambda: balance("whole", None), lambda: balance("split", 500))
    return whole.union(split)


@_query("table_parameters")
def table_parameters(spark, sf_dir):
    """Work and exchanges of both methods, core ratio and pruned share; the bench tunes quota and width (BENCH_FULL)."""
    out = None
    for name, q, d in (("custpart", 1 << 10, 64), ("rmat2", 1 << 10, 64)):
        g = _graph(spark, sf_dir, name)
        one = pipeline.parameter_table(g, g.busiest(), q, d, 48, 8)
        out = one if out is None else out.union(one)
    return out


# Trees and targets.


@_query("tree_parents", _tree_sql("rmat1", last="SELECT id, dist, hops, parent FROM tree"))
def tree_parents(spark, sf_dir):
    g = _graph(spark, sf_dir, "rmat1")
    return trees.build(g, g.busiest()).select("id", "dist", "hops", "parent")


@_query("tree_from_distances", _tree_sql("custpart", last="SELECT id, dist, hops, parent FROM tree"))
def tree_from_distances(spark, sf_dir):
    g, s, d = _solved(spark, sf_dir, "custpart")
    return trees.from_dist(g, d, s).select("id", "dist", "hops", "parent")


@_query("tree_depth_histogram", _tree_sql("custpart", last="SELECT hops, count(*) AS n FROM tree GROUP BY hops"))
def tree_depth_histogram(spark, sf_dir):
    g = _graph(spark, sf_dir, "custpart")
    return trees.build(g, g.busiest()).groupBy("hops").agg(F.count("*").alias("n"))


_TARGET = "(SELECT max(id) FROM tree WHERE dist = (SELECT max(dist) FROM tree))"


@_query("path_to_target", _tree_sql("custpart", f"walk(id, dist, hops) AS (SELECT id, dist, hops FROM tree WHERE id = {_TARGET} UNION ALL SELECT p.id, p.dist, p.hops FROM walk w JOIN tree c ON c.id = w.id JOIN tree p ON p.id = c.parent)", last="SELECT hops AS step, id, dist FROM walk"))
def path_to_target(spark, sf_dir):
    """The path to the farthest vertex, the largest id of equal ones."""
    g = _graph(spark, sf_dir, "custpart")
    t = trees.build(g, g.busiest())
    return trees.path_to(t, t.orderBy(F.desc("dist"), F.desc("id")).first()["id"])


@_query("k_nearest", _with("custpart", _distances(), last="SELECT id, dist, rank FROM (SELECT id, dist, CAST(row_number() OVER (ORDER BY dist, id) AS INTEGER) AS rank FROM sp WHERE dist > 0) WHERE rank <= 25"))
def k_nearest(spark, sf_dir):
    return apps.k_nearest(_solved(spark, sf_dir, "custpart")[2], 25).select("id", "dist", "rank")


@_query("within_radius", _with("custpart", _distances(), last="SELECT id, dist FROM sp WHERE dist <= 40"))
def within_radius(spark, sf_dir):
    g = _graph(spark, sf_dir, "custpart")
    return apps.within_radius(g, g.busiest(), 40).select("id", "dist")


@_query("distance_to_target", _with("custpart", _distances(), last="SELECT id, dist FROM sp WHERE id = (SELECT max(src) FROM edges)"))
def distance_to_target(spark, sf_dir):
    g = _graph(spark, sf_dir, "custpart")
    return apps.distance_to(g, g.busiest(), g.edges.agg(F.max("src")).first()[0]).select("id", "dist")


@_query("betweenness_toy", "SELECT * FROM (VALUES (CAST(0 AS BIGINT), 7.0::DOUBLE), (1, 11.0), (2, 0.0), (3, 11.0), (4, 7.0), (5, 0.0)) t(id, score)")
def betweenness_toy(spark, sf_dir):
    """All six sources: both directions of each pair count."""
    return apps.betweenness(_graph(spark, sf_dir, "toy")).select("id", F.round("score", 6).alias("score"))


@_query("betweenness_custpart")
def betweenness_custpart(spark, sf_dir):
    g = _graph(spark, sf_dir, "custpart")
    return apps.betweenness(g, g.sample_sources(2)).select("id", F.round("score", 6).alias("score"))


# Growing graphs.


@_query("repair_insert_custpart", sssp_sql("custpart"))
def repair_insert_custpart(spark, sf_dir):
    """A tenth of the edges arrives later; the distances end up as if all had been there."""
    g = _graph(spark, sf_dir, "custpart")
    s = g.busiest()
    later = F.pmod(F.xxhash64(F.least("src", "dst"), F.greatest("src", "dst")), F.lit(10)) == 0
    old = WeightedGraph(g.edges.where(~later), extra_vertices=g.vertices).stored(Stages(spark, "old"))
    first = quota.sssp(old, s)
    return repair.insert_edges(old, g.undirected.where(later), first.dist.select("id", "dist"), s)[1].dist.select("id", "dist")


@_query("repair_remove_custpart", f"WITH RECURSIVE und AS MATERIALIZED (SELECT * FROM ({workloads.EDGE_SQL['custpart']}) WHERE (a + b) % 7 > 0), {_both()}, full_ AS MATERIALIZED ({workloads.EDGE_SQL['custpart']}), {_distances(source='(SELECT v FROM (SELECT a AS v FROM full_ UNION ALL SELECT b FROM full_) GROUP BY v ORDER BY count(*) DESC, v LIMIT 1)')} SELECT id, dist FROM sp")
def repair_remove_custpart(spark, sf_dir):
    g, s, d = _solved(spark, sf_dir, "custpart")
    gone = g.undirected.where(F.pmod(F.col("src") + F.col("dst"), F.lit(7)) == 0).select("src", "dst")
    return repair.remove_edges(g, gone, d, s)[1].dist.select("id", "dist")


@_query("stream_insert_timeline")
def stream_insert_timeline(spark, sf_dir):
    """Edges of the event graph arrive as files; distances follow them batch by batch."""
    stages = Stages(spark, "arrivals")
    g = _graph(spark, sf_dir, "timeline")
    edges = g.undirected
    first = WeightedGraph.from_edges(edges.where("src % 8 <> 3"), vertices=g.vertices).stored(stages)
    s = g.busiest()
    folder = f"{stages.base}/incoming"
    edges.where("src % 8 = 3").repartition(2).write.parquet(folder)
    live = incremental.LiveDistances(first, s)
    live.follow(incremental.edge_stream(spark, folder), f"{stages.base}/progress").awaitTermination()
    return live.dist.select("id", "dist")


ORACLE_SQL["stream_insert_timeline"] = sssp_sql("timeline")

_WINDOW = "SELECT time_bucket(INTERVAL '1 hour', ts) AS window_start, user_id, event_type, count(*) AS n, greatest((100 + count(*) // 2) // count(*), 1) AS w FROM events GROUP BY 1, 2, 3"


@_query("window_tumbling_events", _WINDOW)
def window_tumbling_events(spark, sf_dir):
    return incremental.windowed_edges(table(spark, sf_dir, "events"))


@_query("window_session_events", """SELECT min(ts) AS session_start, max(ts) + INTERVAL '30 minutes' AS session_end, user_id, count(*) AS n FROM (
  SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM (
    SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL '30 minutes' THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s""")
def window_session_events(spark, sf_dir):
    return incremental.sessions(table(spark, sf_dir, "events"))


@_query("join_interval_events", "SELECT a.event_id AS src, b.event_id AS dst FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL '600 seconds' AND a.event_id <> b.event_id")
def join_interval_events(spark, sf_dir):
    e = table(spark, sf_dir, "events").select("event_id", "user_id", "ts")
    return relational.interval_join(e, e, "user_id", "ts", "ts", 600).where("event_id <> r_event_id").select(F.col("event_id").alias("src"), F.col("r_event_id").alias("dst"))


@_query("join_asof_events", "SELECT o_orderkey, max_by(event_id, ts) AS asof_event_id FROM (SELECT o_orderkey, event_id, ts FROM orders JOIN events ON user_id = o_custkey AND ts <= o_orderdate) GROUP BY 1 UNION ALL SELECT o_orderkey, NULL FROM orders WHERE NOT EXISTS (SELECT 1 FROM events WHERE user_id = o_custkey AND ts <= o_orderdate)")
def join_asof_events(spark, sf_dir):
    """The last event of an order's customer at or before the order."""
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    e = table(spark, sf_dir, "events").select(F.col("user_id").alias("o_custkey"), "ts", "event_id")
    return relational.asof_join(o, e, "o_custkey", "o_orderdate", "ts", "event_id").select("o_orderkey", "asof_event_id")


@_query("join_range_buckets", _with("custpart", _distances(), last="SELECT b AS bucket, count(*) AS n FROM sp JOIN range(0, 20) r(b) ON dist >= b * 25 AND dist < (b + 1) * 25 GROUP BY 1"))
def join_range_buckets(spark, sf_dir):
    d = _solved(spark, sf_dir, "custpart")[2]
    buckets = spark.range(20).select(F.col("id").alias("bucket"), (F.col("id") * 25).alias("low"), ((F.col("id") + 1) * 25).alias("high"))
    return relational.range_join(d, buckets, "dist", "low", "high", 50).groupBy("bucket").agg(F.count("*").alias("n"))


@_query("join_salted_worddoc", _with("worddoc", last="SELECT src AS id, sum(w) AS total FROM edges JOIN (SELECT src AS k, count(*) AS d FROM edges GROUP BY 1 HAVING count(*) > 50) h ON h.k = edges.src GROUP BY 1").replace("sum(w)", "CAST(sum(w) AS BIGINT)"))
def join_salted_worddoc(spark, sf_dir):
    """Edges of hubs only, through a salted join."""
    g = workloads.graph(spark, sf_dir, "worddoc")
    hubs = g.degrees.where("degree > 50").select(F.col("id").alias("src"))
    return relational.salted_join(g.edges, hubs, "src").groupBy(F.col("src").alias("id")).agg(F.sum("w").alias("total"))


@_query("topk_hubs", _with("worddoc", last="SELECT src AS id, count(*) AS degree FROM edges GROUP BY 1 ORDER BY degree DESC, id LIMIT 20"))
def topk_hubs(spark, sf_dir):
    return workloads.graph(spark, sf_dir, "worddoc").degrees.orderBy(F.desc("degree"), "id").limit(20)


@_query("rollup_nations", "SELECT n_regionkey, c_nationkey, count(*) AS customers, CAST(round(sum(c_acctbal) * 100) AS BIGINT) AS cents FROM customer JOIN nation ON n_nationkey = c_nationkey GROUP BY ROLLUP (n_regionkey, c_nationkey)")
def rollup_nations(spark, sf_dir):
    c, n = table(spark, sf_dir, "customer"), table(spark, sf_dir, "nation")
    return c.join(n, F.col("n_nationkey") == F.col("c_nationkey")).rollup("n_regionkey", "c_nationkey").agg(F.count("*").alias("customers"), F.round(F.sum("c_acctbal") * 100).cast("long").alias("cents"))


@_query("edges_common", f"SELECT a, b FROM ({workloads.EDGE_SQL['drawn1']}) INTERSECT SELECT a, b FROM ({workloads.EDGE_SQL['drawn2']})")
def edges_common(spark, sf_dir):
    """Edges that both graphs have.

    Each side is distinct already, so ``intersectAll`` has the same rows as ``intersect``, which becomes a join; drawn edges look
    as small as the keys that they come from, so that join's right side, of millions of rows, went through the driver.
    """
    one, two = (workloads.graph(spark, sf_dir, n).undirected.select(F.col("src").alias("a"), F.col("dst").alias("b")) for n in ("drawn1", "drawn2"))
    return one.intersectAll(two)


@_query("distance_smoothed", _with("custpart", _distances(), last="SELECT dist, CAST(sum(n) OVER (ORDER BY dist ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS BIGINT) AS near FROM (SELECT dist, count(*) AS n FROM sp GROUP BY dist)"))
def distance_smoothed(spark, sf_dir):
    d = _solved(spark, sf_dir, "custpart")[2].groupBy("dist").agg(F.count("*").alias("n"))
    return d.select("dist", F.sum("n").over(Window.orderBy("dist").rowsBetween(-2, 2)).alias("near"))


# Joins, frames and functions around the measures.


@_query("join_bucketed_custpart", _with("custpart", _distances(), last="SELECT src AS id, CAST(sum(w + dist) AS BIGINT) AS total FROM edges JOIN sp ON sp.id = src GROUP BY 1"))
def join_bucketed_custpart(spark, sf_dir):
    """Adjacency and distances bucketed alike: neither side is exchanged."""
    g, _, d = _solved(spark, sf_dir, "custpart")
    both = reports.bucketed(g.edges.withColumnRenamed("src", "id"), "id", 8, "adjacency").join(reports.bucketed(d.select("id", "dist"), "id", 8, "distances").hint("merge"), "id")
    return both.groupBy("id").agg(F.sum(F.col("w") + F.col("dist")).alias("total"))


for _how in ("shuffle_hash", "merge"):

    @_query(f"join_{_how}_custpart", _with("custpart", _distances(), last="SELECT dst AS id, min(w + dist) AS cand FROM edges JOIN sp ON sp.id = src GROUP BY 1"))
    def _hinted(spark, sf_dir, how=_how):
        g, _, d = _solved(spark, sf_dir, "custpart")
        both = reports.hinted_join(g.edges.withColumnRenamed("src", "id"), d.select("id", "dist"), "id", how)
        return both.groupBy(F.col("dst").alias("id")).agg(F.min(F.col("w") + F.col("dist")).alias("cand"))


@_query("pivot_segments", "SELECT c_nationkey, " + ", ".join(f"count(*) FILTER (WHERE c_mktsegment = '{x}') AS {x.lower()}" for x in ("AUTOMOBILE", "BUILDING", "HOUSEHOLD")) + " FROM customer GROUP BY 1")
def pivot_segments(spark, sf_dir):
    runs = table(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("graph"), F.col("c_mktsegment").alias("method"), F.lit(1).cast("long").alias("syncs"))
    wide = reports.by_method(runs, ["AUTOMOBILE", "BUILDING", "HOUSEHOLD"])
    return wide.select(F.col("graph").alias("c_nationkey"), *(F.coalesce(x, F.lit(0)).alias(x.lower()) for x in ("AUTOMOBILE", "BUILDING", "HOUSEHOLD")))


_AS_RUNS = "(SELECT c_mktsegment AS graph, c_nationkey AS method, c_custkey AS relaxations FROM customer)"


def _as_runs(spark, sf_dir):
    return table(spark, sf_dir, "customer").select(F.col("c_mktsegment").alias("graph"), F.col("c_nationkey").alias("method"), F.col("c_custkey").alias("relaxations"))


@_query("grouping_sets_customers", f"SELECT graph, method, CAST(grouping(graph, method) AS BIGINT) AS level, count(*) AS runs, CAST(sum(relaxations) AS BIGINT) AS relaxations FROM {_AS_RUNS} GROUP BY GROUPING SETS ((graph), (method), ())")
def grouping_sets_customers(spark, sf_dir):
    return reports.grouping_sets(_as_runs(spark, sf_dir))


@_query("cube_customers", f"SELECT graph, method, count(*) AS runs, CAST(sum(relaxations) AS BIGINT) AS relaxations FROM {_AS_RUNS} GROUP BY CUBE (graph, method)")
def cube_customers(spark, sf_dir):
    return reports.cube(_as_runs(spark, sf_dir))


@_query("quantiles_custpart", _with("custpart", last="SELECT quantile_cont(w, 0.5) AS q50, quantile_cont(w, 0.9) AS q90, quantile_cont(w, 0.99) AS q99, count(DISTINCT w) AS \"distinct\", bool_and(w >= 0) AS none_negative, bool_or(w = 0) AS some_zero FROM und"))
def quantiles_custpart(spark, sf_dir):
    return reports.quantiles(workloads.graph(spark, sf_dir, "custpart").undirected, "w")


@_query("ranks_degrees", _with("custpart", last="SELECT id, side, degree, round(cume_dist() OVER (PARTITION BY side ORDER BY degree), 9) AS cume, round(percent_rank() OVER (PARTITION BY side ORDER BY degree), 9) AS percent, CAST(ntile(4) OVER (PARTITION BY side ORDER BY degree, id) AS INTEGER) AS tile FROM (SELECT src AS id, src % 2 AS side, count(*) AS degree FROM edges GROUP BY 1)"))
def ranks_degrees(spark, sf_dir):
    d = workloads.graph(spark, sf_dir, "custpart").degrees.withColumn("side", F.col("id") % 2)
    return reports.ranks(d, "side", "degree").withColumns({c: F.round(c, 9) for c in ("cume", "percent")})


@_query("range_frame_events", "SELECT event_id, CAST(count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL '6 hours' PRECEDING AND CURRENT ROW) AS BIGINT) AS recent FROM events")
def range_frame_events(spark, sf_dir):
    return reports.recent(table(spark, sf_dir, "events"), "user_id", "ts", 6 * 3600).select("event_id", "recent")


@_query("edges_left_over", f"SELECT w FROM ({workloads.EDGE_SQL['drawn1']}) EXCEPT ALL SELECT w FROM ({workloads.EDGE_SQL['drawn2']})")
def edges_left_over(spark, sf_dir):
    return reports.only_in(*(workloads.graph(spark, sf_dir, n).undirected.select("w") for n in ("drawn1", "drawn2")))


@_query("map_profile_events", "SELECT user_id, CAST(count(*) AS INTEGER) AS kinds, string_agg(event_type || '=' || n, ',' ORDER BY event_type) AS text FROM (SELECT user_id, event_type, count(*) AS n FROM events WHERE event_type IS NOT NULL GROUP BY 1, 2) GROUP BY 1")
def map_profile_events(spark, sf_dir):
    return reports.profile(table(spark, sf_dir, "events"), "user_id", "event_type").select("user_id", F.size("counts").alias("kinds"), "text")


@_query("json_weights_events", "SELECT user_id, CAST(sum(CAST(json_extract_string(props, '$.k') AS BIGINT) + 1) AS BIGINT) AS total FROM events GROUP BY 1")
def json_weights_events(spark, sf_dir):
    return reports.json_weight(table(spark, sf_dir, "events"), "props", "k").groupBy("user_id").agg(F.sum("w").alias("total"))


@_query("neighbours_nearest", _with("custpart", last="SELECT id, CAST(place - 1 AS INTEGER) AS place, dst, w FROM (SELECT src AS id, dst, w, row_number() OVER (PARTITION BY src ORDER BY w, dst) AS place FROM edges WHERE src % 50 = 0) WHERE place <= 3"))
def neighbours_nearest(spark, sf_dir):
    g = workloads.graph(spark, sf_dir, "custpart")
    return reports.neighbours(g, g.vertices.where("id % 50 = 0"), 3)


@_query("path_recursive", ORACLE_SQL["path_to_target"])
def path_recursive(spark, sf_dir):
    g = _graph(spark, sf_dir, "custpart")
    t = trees.build(g, g.busiest())
    return reports.walk_sql(t, t.orderBy(F.desc("dist"), F.desc("id")).first()["id"])


@_query("path_walker", _tree_sql("rmat1", last="SELECT hops AS step, count(*) AS n FROM (SELECT unnest(range(0, hops + 1)) AS hops FROM tree) GROUP BY 1").replace("SELECT hops AS step", "SELECT CAST(hops AS INTEGER) AS step"))
def path_walker(spark, sf_dir):
    """All paths of the tree through a table function: how many have so many steps."""
    g = _graph(spark, sf_dir, "rmat1")
    reports.register_walk(spark)
    trees.paths(trees.build(g, g.busiest())).createOrReplaceTempView("walked_paths")
    return spark.sql("SELECT w.step, count(*) AS n FROM walked_paths, LATERAL walk_path(path) w GROUP BY w.step")


@_query("log_sum_weights", _with("custpart", last="SELECT src AS id, round(ln(sum(exp(w / 64.0))), 6) AS log_sum FROM edges GROUP BY 1"))
def log_sum_weights(spark, sf_dir):
    e = workloads.graph(spark, sf_dir, "custpart").edges.select(F.col("src").alias("id"), (F.col("w") / 64).alias("x"))
    return reports.log_sums(e, "id", "x").select("id", F.round("log_sum", 6).alias("log_sum"))


@_query("weights_portable", ORACLE_SQL["weights_uniform"])
def weights_portable(spark, sf_dir):
    return workloads.graph(spark, sf_dir, "partattr").undirected.select(F.col("src").alias("a"), F.col("dst").alias("b"), reports.portable_weight()("src", "dst").alias("w"))


@_query("sssp_custpart_cost", _with("custpart", _distances(weight="(2 * e.w + e.src % 3 + e.dst % 3)"), last="SELECT id, dist FROM sp"))
def sssp_custpart_cost(spark, sf_dir):
    """A cost of the user's own in place of the weight."""
    g = reports.with_cost(_graph(spark, sf_dir, "custpart"), 2 * F.col("w") + F.col("src") % 3 + F.col("dst") % 3).stored(Stages(spark, "cost"), check=True)
    return quota.sssp(g, g.busiest(), quota=1 << 10).dist.select("id", "dist")
