"""Experiment graphs over the given tables, each with the SQL that another engine builds it by.

``BUILDERS[name](spark, sf_dir)`` gives raw ``(src, dst, w)`` rows; ``graph`` makes them a graph.
``EDGE_SQL[name]`` is DuckDB SQL of the same undirected edges ``(a, b, w)``, a < b.
"""

from __future__ import annotations

import math
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import weights
from .functions.ids import dense_rank
from .graph import WeightedGraph
from .plans.stages import Stages, small
from .sources import generators
from .sources.tables import table

TOY = [(0, 1, 1), (0, 2, 2), (1, 3, 3), (1, 4, 8), (2, 5, 8), (3, 4, 1), (4, 5, 1)]


def _pairs(df: DataFrame, a, b, w=None) -> DataFrame:
    out = df.select(a.cast("long").alias("src"), b.cast("long").alias("dst"), *([w.alias("w")] if w is not None else []))
    return out if w is not None else out.withColumn("w", weights.uniform())


def toy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Six vertices with hand-computed results."""
    return spark.createDataFrame(TOY, "src long, dst long, w long")


def copurchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts of one order: an order of N parts adds 1 / (N - 1) to each pair; weight 100 / strength."""
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").distinct()
    # Orders hold a handful of parts, so a pair list per order is bounded by the schema.
    sized = items.groupBy("l_orderkey").agg(F.sort_array(F.collect_list("l_partkey")).alias("parts")).where(F.size("parts") > 1)
    first = sized.select("parts", F.posexplode("parts").alias("i", "src"), (F.lit(1_000_000_000).cast("long") / (F.size("parts") - 1)).cast("long").alias("s"))
    pairs = first.select("src", "s", F.explode(F.expr("slice(parts, i + 2, size(parts))")).alias("dst"))
    return pairs.groupBy("src", "dst").agg(F.sum("s").alias("strength")).select("src", "dst", weights.from_strength("strength").alias("w"))


def timeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events linked to the next one overall and of the same user: low degrees, long paths."""
    e = table(spark, sf_dir, "events").select("event_id", "ts", "user_id")
    own = e.withColumn("dst", F.lead("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id")))
    # The overall order is by hour first, so no window holds all events; hours are chained after.
    hour = F.date_trunc("hour", "ts")
    in_hour = Window.partitionBy("hour").orderBy("ts", "event_id")
    chained = e.withColumn("hour", hour).withColumn("dst", F.lead("event_id").over(in_hour))
    ends = chained.groupBy("hour").agg(F.min_by("event_id", F.struct("ts", "event_id")).alias("head"), F.max_by("event_id", F.struct("ts", "event_id")).alias("tail"))
    # One row an hour: a global window over hours stays small for centuries of data.
    bridges = ends.withColumn("dst", F.lead("head").over(Window.orderBy("hour"))).select(F.col("tail").alias("event_id"), "dst")
    linked = own.select("event_id", "dst").union(chained.select("event_id", "dst")).union(bridges).where("dst is not null")
    return _pairs(linked, F.col("event_id"), F.col("dst"))


#: Orders of a partition up to which they are joined by hash.
HASHED_ORDERS = 1 << 20


def custpart(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers and the parts they ordered."""
    o, item = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    # Line items need not be sorted where a partition's orders fit memory by far.
    if o.count() <= HASHED_ORDERS * int(spark.conf.get("spark.sql.shuffle.partitions")):
        o = o.hint("shuffle_hash")
    both = o.join(item, F.col("o_orderkey") == F.col("l_orderkey")).select("o_custkey", "l_partkey")
    return _pairs(both, F.col("o_custkey") * 2, F.col("l_partkey") * 2 + 1)


def _ranked(names: DataFrame, column: str) -> DataFrame:
    """Distinct values with dense numbers from 1 in order."""
    return dense_rank(names, column)


def _split(batches):
    """mapInArrow: (doc_id, UTF-8 text) -> (doc_id, word), each word of a row once."""
    for b in batches:
        docs, words = [], []
        for doc, text in zip(b.column("doc_id").to_pylist(), b.column("text").to_pylist(), strict=True):
            found = set(re.findall(rb"[a-z]{4,}", text.lower()))  # of bytes, only A-Z become lower
            docs.append(np.full(len(found), doc, np.int64))
            words += found
        if words:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(docs)), pa.array(words, pa.binary()).cast(pa.string())], names=["doc_id", "word"])


def _words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(doc_id, word), each word of a row once: runs of four or more ASCII letters, lower-cased."""
    d = table(spark, sf_dir, "documents").where("doc_id is not null and text is not null")
    # Made distinct row by row, without a shuffle; rows of one doc_id meet as edges.
    return d.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("binary").alias("text")).mapInArrow(_split, "doc_id long, word string")


def worddoc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents and their words: a few words are in most documents."""
    w = _words(spark, sf_dir)
    # Few distinct words go to all tasks, so that (document, word) rows are not shuffled as text.
    return _pairs(w.join(small(_ranked(w, "word")), "word"), F.col("doc_id") * 2, F.col("rank") * 2 + 1)


def rmat(kind: int):
    def build(spark: SparkSession, sf_dir: str, scale: int | None = None) -> DataFrame:
        # About as many vertices as there are parts: generated graphs grow with the tables.
        return generators.rmat(spark, scale or max(1, round(math.log2(max(2, table(spark, sf_dir, "part").count())))), kind)

    build.__doc__ = f"Recursive-quadrant graph of type {kind}; scale: log2 of the vertices."
    return build


def drawn(kind: int):
    def build(spark: SparkSession, sf_dir: str) -> DataFrame:
        p = table(spark, sf_dir, "part").select("p_partkey").where("p_partkey is not null")
        scale = max(1, round(math.log2(max(2, p.count()))))
        # Keys are few bytes for much hashing: they are dealt to all tasks first.
        p = p.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "p_partkey")
        return generators.rmat(spark, scale, kind, numbers=p.select(F.explode(F.expr("transform(sequence(0, 15), k -> p_partkey * 16L + k)")).alias("n")))

    build.__doc__ = f"Recursive-quadrant graph of type {kind} with 16 edges a part, drawn by the part's key."
    return build


def sixths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Six vertices: the remainders of the parts and suppliers of all line items, with loops and many parallel edges."""
    item = table(spark, sf_dir, "lineitem").where("l_partkey is not null and l_suppkey is not null")
    # Parallel edges go before weights are hashed.
    pairs = item.select(F.pmod("l_partkey", F.lit(6)).alias("a"), F.pmod("l_suppkey", F.lit(6)).alias("b")).distinct()
    return _pairs(pairs, F.col("a"), F.col("b"))


def weblinks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hosts and the links on their pages."""
    p = table(spark, sf_dir, "pages").select("url", "html")
    links = p.select(F.concat(F.lit("h"), F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1)).alias("h"), F.explode(F.regexp_extract_all("html", F.lit('<a href="([^"]*)"'), F.lit(1))).alias("href"))
    links = links.select("h", F.concat(F.lit("l"), "href").alias("l")).distinct()
    names = _ranked(links.select(F.col("h").alias("name")).union(links.select("l")), "name")
    a, b = names.select(F.col("name").alias("h"), F.col("rank").alias("x")), names.select(F.col("name").alias("l"), F.col("rank").alias("y"))
    return _pairs(links.join(a, "h").join(b, "l"), F.col("x"), F.col("y"))


#: Vectors of a block that is compared at once.
KNN_BLOCK = 2048


#: Blocks of a group, at most: a task holds two groups.
KNN_GROUP = 32


def _nearest(k: int):
    """(blocks of queries, blocks of vectors) of one pair of groups -> the ``k`` nearest of the group for each query."""

    def kernel(key, asked: pa.Table, known: pa.Table) -> pa.Table:
        found = [(np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0))]
        flats = lambda t, c: [np.frombuffer(x.as_buffer(), np.float64).reshape(-1, key[0].as_py()) for x in t.column(c)]
        names = [(np.array(x, np.int64), flat) for x, flat in zip(known.column("ids").to_pylist(), flats(known, "v"), strict=True)]
        for q_ids, x in zip(asked.column("q_ids").to_pylist(), flats(asked, "q"), strict=True):
            q_ids, floor = np.array(q_ids, np.int64), np.full(len(q_ids), -np.inf)
            best = [np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)]
            for ids, y in names:
                cos = x @ y.T
                # A place that is certain of ``k`` others: what is below it can't be among the nearest, rounded or not.
                place = k + int(np.unique(ids, return_counts=True)[1].max())
                if len(ids) > place and np.isneginf(floor).any():
                    floor = np.maximum(floor, np.partition(cos, len(ids) - place, axis=1)[:, len(ids) - place] - 2e-9)
                at, j = np.nonzero(cos >= floor[:, None])
                other = ids[j] != q_ids[at]
                at, j = at[other], j[other]
                at, dst, near = (np.concatenate(c) for c in zip(best, (at, ids[j], np.round(cos[at, j], 9)), strict=True))
                order = np.lexsort((dst, -near, at))
                at, dst, near = at[order], dst[order], near[order]
                rank = np.arange(len(at)) - np.searchsorted(at, at)
                best = [c[rank < k] for c in (at, dst, near)]
                last = rank == k - 1
                floor[at[last]] = np.maximum(floor[at[last]], near[last] - 2e-9)
            found.append((q_ids[best[0]], best[1], best[2]))
        return pa.table(dict(zip(("src", "dst", "cos"), (pa.array(np.concatenate(c)) for c in zip(*found, strict=True)), strict=True)))

    return kernel


def _blocks(v: DataFrame, ids: str, vectors: str) -> tuple[DataFrame, int]:
    """Unit vectors ``v(vec_id, embedding)`` in blocks of about KNN_BLOCK rows of one dimension, and the number of blocks."""
    spark, sized = v.sparkSession, v.withColumn("dim", F.size("embedding"))
    count = max(1, -(-v.count() // KNN_BLOCK))

    def pack(key: tuple[pa.Scalar, ...], t: pa.Table) -> pa.Table:
        x = np.array(t.column("embedding").to_pylist(), np.float64)
        x = x / np.sqrt((x * x).sum(axis=1, keepdims=True))
        return pa.table({"dim": pa.array([key[0].as_py()], pa.int32()), "block": pa.array([key[1].as_py()], pa.int64()), ids: pa.array([t.column("vec_id").to_pylist()], pa.list_(pa.int64())), vectors: pa.array([x.tobytes()], pa.binary())})

    dealt = sized.withColumn("_block", F.pmod(F.xxhash64("vec_id"), F.lit(count)))
    packed = dealt.groupBy("dim", "_block").applyInArrow(pack, f"dim int, block long, {ids} array<long>, {vectors} binary")
    return Stages(spark, "vectors").write(packed, vectors)[0], count


def knn(spark: SparkSession, sf_dir: str, k: int = 4, fractional: bool = False, every: int = 50) -> DataFrame:
    """Each vector whose id is divisible by ``every`` and its ``k`` nearest of all by cosine, ties by id; weight 1 - cosine
    (times 1000, rounded).

    All vectors are compared, block by block; what is left of each block meets once more.  Vectors without a direction (null, or all
    zero) have no neighbours.
    """
    long = F.exists("embedding", lambda x: x != 0) & F.forall("embedding", lambda x: x.isNotNull())
    v = table(spark, sf_dir, "embeddings").select("vec_id", "embedding").where(F.col("vec_id").isNotNull() & F.coalesce(long, F.lit(False)))
    (asked, n_asked), (known, n_known) = _blocks(v.where(f"vec_id % {every} = 0"), "q_ids", "q"), _blocks(v, "ids", "v")
    # A grid of groups: enough for all tasks, and few enough copies of the vectors.
    wanted = 2 * int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = min(n_asked, max(-(-n_asked // KNN_GROUP), math.isqrt(wanted)))
    cols = min(n_known, max(-(-n_known // KNN_GROUP), -(-wanted // rows)))
    of = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    left = asked.withColumn("row", F.pmod("block", F.lit(rows)).cast("int")).withColumn("col", of(cols))
    right = known.withColumn("col", F.pmod("block", F.lit(cols)).cast("int")).withColumn("row", of(rows))
    met = left.groupBy("dim", "row", "col").cogroup(right.groupBy("dim", "row", "col")).applyInArrow(_nearest(k), "src long, dst long, cos double")
    near = met.withColumn("n", F.row_number().over(Window.partitionBy("src").orderBy(F.desc("cos"), "dst"))).where(F.col("n") <= k)
    w = (1 - F.col("cos")) if fractional else F.round((1 - F.col("cos")) * 1000).cast("long")
    return near.select("src", "dst", w.alias("w"))


def geo(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers and suppliers under nations under regions: extreme hubs, separate trees."""
    c, s, n = (table(spark, sf_dir, t) for t in ("customer", "supplier", "nation"))
    up = c.select((F.col("c_custkey") * 4).alias("a"), (F.col("c_nationkey").cast("long") * 4 + 1).alias("b"))
    up = up.union(s.select(F.col("s_suppkey") * 4 + 2, F.col("s_nationkey").cast("long") * 4 + 1))
    up = up.union(n.select(F.col("n_nationkey").cast("long") * 4 + 1, F.col("n_regionkey").cast("long") * 4 + 3))
    return _pairs(up.where("a is not null and b is not null"), F.col("a"), F.col("b"))


def dialog(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Turns of conversations, chained: many components."""
    t = table(spark, sf_dir, "conversations").select("conv_id", "turn").where("conv_id is not null and turn is not null").distinct()
    t = t.withColumn("next", F.lead("turn").over(Window.partitionBy("conv_id").orderBy("turn"))).where("next is not null")
    return _pairs(t, F.col("conv_id") * 1000 + F.col("turn"), F.col("conv_id") * 1000 + F.col("next"))


def topics(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents and their attributes, some of which are null."""
    d, lab = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    attr = d.select("doc_id", F.concat(F.lit("L"), "lang").alias("name")).union(d.select("doc_id", F.concat(F.lit("S"), "source")))
    attr = attr.union(lab.select("doc_id", F.concat(F.lit("Q"), F.col("quality").cast("string")))).union(lab.select("doc_id", F.concat(F.lit("T"), F.col("toxic").cast("string"))))
    attr = attr.where("name is not null and doc_id is not null").distinct()
    return _pairs(attr.join(_ranked(attr, "name"), "name"), F.col("doc_id") * 2, F.col("rank") * 2 + 1)


def leak(spark: SparkSession, sf_dir: str, run: int = 8) -> DataFrame:
    """Documents and benchmark items that share runs of eight words; weight 100 / shared runs."""

    def grams(df, key):
        ws = df.select(key, F.regexp_extract_all(F.coalesce("text", F.lit("")), F.lit(r"[^\x20\x09-\x0D]+"), F.lit(0)).alias("ws")).where(F.size("ws") >= run)
        at = ws.select(key, "ws", F.explode(F.sequence(F.lit(1), F.size("ws") - (run - 1))).alias("i"))
        return at.select(key, F.array_join(F.slice("ws", F.col("i"), run), " ").alias("g")).distinct()

    d, b = grams(table(spark, sf_dir, "documents"), "doc_id"), grams(table(spark, sf_dir, "benchmark"), "item_id")
    met = d.join(b, "g").groupBy("doc_id", "item_id").agg(F.count("*").alias("n"))
    return _pairs(met, F.col("doc_id") * 2, F.col("item_id") * 2 + 1, F.greatest(F.expr("(100L + n div 2) div n"), F.lit(1).cast("long")))


def partattr(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts and their brand, type and size."""
    p = table(spark, sf_dir, "part")
    attr = p.select("p_partkey", F.concat(F.lit("B"), "p_brand").alias("name")).union(p.select("p_partkey", F.concat(F.lit("T"), "p_type"))).union(p.select("p_partkey", F.concat(F.lit("S"), F.col("p_size").cast("string"))))
    attr = attr.where("name is not null").distinct()
    return _pairs(attr.join(_ranked(attr, "name"), "name"), F.col("p_partkey") * 2, F.col("rank") * 2 + 1)


BUILDERS = {"toy": toy, "copurchase": copurchase, "timeline": timeline, "custpart": custpart, "worddoc": worddoc, "rmat1": rmat(1), "rmat2": rmat(2), "weblinks": weblinks, "knn": knn, "geo": geo, "dialog": dialog, "topics": topics, "leak": leak, "partattr": partattr}
#: Graphs over given tables in place of generated ones, for the queries that only look at edges.
BUILDERS |= {"drawn1": drawn(1), "drawn2": drawn(2), "sixths": sixths}


#: Graphs whose weights are hashes of their edges, and whose rows repeat edges.
_HASHED = ("custpart", "worddoc")


def graph(spark: SparkSession, sf_dir: str, name: str, **options) -> WeightedGraph:
    if name in _HASHED:
        return WeightedGraph.from_edges(BUILDERS[name](spark, sf_dir, **options).select("src", "dst"), name=name, weigh=weights.uniform())
    return WeightedGraph.from_edges(BUILDERS[name](spark, sf_dir, **options), name=name, validate=False)


_MD5 = "CAST(('0x' || substr(md5(CAST(least(a, b) AS VARCHAR) || '-' || CAST(greatest(a, b) AS VARCHAR)), 1, 8)) AS BIGINT)"


def _sql(raw: str, weight: str | None = None) -> str:
    """Undirected edges of ``raw(a, b[, w])``."""
    w = f"{_MD5} % 256 + 1" if weight is None else weight
    return f"SELECT least(a, b) AS a, greatest(a, b) AS b, min(w) AS w FROM (SELECT a, b, CAST({w} AS BIGINT) AS w FROM ({raw})) WHERE a <> b GROUP BY 1, 2"


def _rmat_sql(kind: int, scale: int = 11) -> str:
    (a, b, c, _), zero = generators.QUADRANTS[kind]
    p = lambda level: f"(CAST(('0x' || substr(md5(n || '-{level}-7'), 1, 8)) AS BIGINT) % 100)"
    src = " + ".join(f"CASE WHEN p{k} >= {a + b} THEN {1 << (scale - 1 - k)} ELSE 0 END" for k in range(scale))
    dst = " + ".join(f"CASE WHEN (p{k} >= {a} AND p{k} < {a + b}) OR p{k} >= {a + b + c} THEN {1 << (scale - 1 - k)} ELSE 0 END" for k in range(scale))
    bits = ", ".join(f"{p(k)} AS p{k}" for k in range(scale))
    return _sql(f"SELECT CAST({src} AS BIGINT) AS a, CAST({dst} AS BIGINT) AS b FROM (SELECT {bits} FROM (SELECT CAST(range AS VARCHAR) AS n FROM range({16 << scale})))", f"{_MD5} % 256 + {0 if zero else 1}")


def _drawn_sql(kind: int) -> str:
    (a, b, c, _), zero = generators.QUADRANTS[kind]
    scale = "SELECT CAST(greatest(1, round(log2(greatest(2, count(p_partkey))))) AS INTEGER) AS scale FROM part"
    levels = f"SELECT p_partkey * 16 + k AS n, scale, unnest(range(scale)) AS level FROM (SELECT DISTINCT p_partkey FROM part WHERE p_partkey IS NOT NULL), range(16) r(k), ({scale})"
    bits = f"SELECT n, CAST(pow(2, scale - 1 - level) AS BIGINT) AS bit, CAST(('0x' || substr(md5(n || '-' || level || '-7'), 1, 8)) AS BIGINT) % 100 AS p FROM ({levels})"
    side = lambda test: f"CAST(sum(CASE WHEN {test} THEN bit ELSE 0 END) AS BIGINT)"
    return _sql(f"SELECT {side(f'p >= {a + b}')} AS a, {side(f'(p >= {a} AND p < {a + b}) OR p >= {a + b + c}')} AS b FROM ({bits}) GROUP BY n", f"{_MD5} % 256 + {0 if zero else 1}")


_RUN8 = r"""SELECT DISTINCT {key}, array_to_string(ws[i:i + 7], ' ') AS g FROM (
  SELECT {key}, ws, unnest(range(1, len(ws) - 6)) AS i FROM (SELECT {key}, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM {table}))"""

EDGE_SQL = {
    "toy": "SELECT * FROM (VALUES " + ", ".join(f"({a}::BIGINT, {b}::BIGINT, {w}::BIGINT)" for a, b, w in TOY) + ") t(a, b, w)",
    "copurchase": """
      WITH items AS (SELECT DISTINCT l_orderkey AS o, l_partkey AS p FROM lineitem), n AS (SELECT o, count(*) AS n FROM items GROUP BY o HAVING count(*) > 1)
      SELECT a, b, CAST(greatest((100000000000 + s // 2) // s, 1) AS BIGINT) AS w FROM (
        SELECT x.p AS a, y.p AS b, CAST(sum(1000000000 // (n - 1)) AS BIGINT) AS s FROM items x JOIN items y ON x.o = y.o AND x.p < y.p JOIN n ON n.o = x.o GROUP BY 1, 2)""",
    "timeline": _sql("""SELECT event_id AS a, lead(event_id) OVER (ORDER BY ts, event_id) AS b FROM events
      UNION ALL SELECT event_id, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) FROM events"""),
    "custpart": _sql("SELECT DISTINCT o_custkey * 2 AS a, l_partkey * 2 + 1 AS b FROM orders JOIN lineitem ON o_orderkey = l_orderkey"),
    "worddoc": _sql("""SELECT doc_id * 2 AS a, dense_rank() OVER (ORDER BY word) * 2 + 1 AS b
      FROM (SELECT DISTINCT doc_id, lower(w) AS word FROM (SELECT doc_id, unnest(regexp_extract_all(text, '[A-Za-z]{4,}')) AS w FROM documents))"""),
    "rmat1": _rmat_sql(1),
    "rmat2": _rmat_sql(2),
    "weblinks": _sql("""WITH l AS (SELECT DISTINCT 'h' || regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS h, 'l' || unnest(regexp_extract_all(html, '<a href="([^"]*)"', 1)) AS l FROM pages),
      r AS (SELECT name, dense_rank() OVER (ORDER BY name COLLATE "C") AS rank FROM (SELECT h AS name FROM l UNION SELECT l FROM l))
      SELECT x.rank AS a, y.rank AS b FROM l JOIN r x ON x.name = l.h JOIN r y ON y.name = l.l""".replace(' COLLATE "C"', "")),
    "geo": _sql("""SELECT c_custkey * 4 AS a, c_nationkey::BIGINT * 4 + 1 AS b FROM customer UNION ALL SELECT s_suppkey * 4 + 2, s_nationkey::BIGINT * 4 + 1 FROM supplier
      UNION ALL SELECT n_nationkey::BIGINT * 4 + 1, n_regionkey::BIGINT * 4 + 3 FROM nation"""),
    "dialog": _sql("SELECT conv_id * 1000 + turn AS a, conv_id * 1000 + lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS b FROM (SELECT DISTINCT conv_id, turn FROM conversations)"),
    "topics": _sql("""WITH t AS (SELECT doc_id, 'L' || lang AS name FROM documents UNION SELECT doc_id, 'S' || source FROM documents
        UNION SELECT doc_id, 'Q' || quality FROM labels UNION SELECT doc_id, 'T' || toxic FROM labels)
      SELECT doc_id * 2 AS a, dense_rank() OVER (ORDER BY name) * 2 + 1 AS b FROM t WHERE name IS NOT NULL"""),
    "leak": _sql(f"""SELECT doc_id * 2 AS a, item_id * 2 + 1 AS b, count(*) AS n FROM ({_RUN8.format(key="doc_id", table="documents")}) JOIN ({_RUN8.format(key="item_id", table="benchmark")}) USING (g) GROUP BY 1, 2""", "greatest((100 + n // 2) // n, 1)"),
    "partattr": _sql("""WITH t AS (SELECT p_partkey, 'B' || p_brand AS name FROM part UNION SELECT p_partkey, 'T' || p_type FROM part UNION SELECT p_partkey, 'S' || p_size FROM part)
      SELECT p_partkey * 2 AS a, dense_rank() OVER (ORDER BY name) * 2 + 1 AS b FROM t WHERE name IS NOT NULL"""),
}

EDGE_SQL |= {
    "drawn1": _drawn_sql(1),
    "drawn2": _drawn_sql(2),
    "sixths": _sql("SELECT l_partkey % 6 AS a, l_suppkey % 6 AS b FROM lineitem"),
}

#: The source of each graph at scale 0.01: its vertex of highest degree, the least id of equal ones.
def source_sql(edges: str = "edges") -> str:
    return f"(SELECT src FROM {edges} GROUP BY src ORDER BY count(*) DESC, src LIMIT 1)"
