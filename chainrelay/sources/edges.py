"""Graphs on the given tables: each has edges and vertices for Spark and the same edges as SQL for the oracle."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from chainrelay import lcg
from chainrelay.session import table

LAYER = 1_000_000_000_000


@dataclass(frozen=True)
class Fixture:
    name: str
    edges: Callable[[SparkSession, str], DataFrame]
    vertices: Callable[[SparkSession, str], DataFrame]
    sql: str  # SELECT src, dst
    vertex_sql: str  # SELECT vid, tag
    chain_sql: str | None = None  # SELECT vid, cid, oid of natural chains
    chains: Callable[[SparkSession, str], DataFrame] | None = None


def _random(table_name: str, key: str, d: int) -> Fixture:
    def edges(spark, sf):
        base = table(spark, sf, table_name).select(F.col(key).cast("long").alias("i"))
        n = base.agg(F.count("*").alias("n"))
        slots = base.join(F.broadcast(n)).select("i", "n", F.explode(F.expr(f"sequence(0, {d - 1})")).alias("j"))
        met = slots.select("i", F.expr(lcg.partner_sql("i", "j", "n", lcg.SPARK_DIV)).alias("t")).where("i <> t")
        return met.select(F.least("i", "t").alias("src"), F.greatest("i", "t").alias("dst")).distinct()

    sql = f"""SELECT DISTINCT least(i, t) AS src, greatest(i, t) AS dst FROM (
      SELECT i, {lcg.partner_sql("i", "j", "n", lcg.DUCK_DIV)} AS t
      FROM (SELECT CAST({key} AS BIGINT) AS i FROM {table_name}), (SELECT count(*) AS n FROM {table_name}), (SELECT unnest(range(0, {d})) AS j)) WHERE i <> t"""
    return Fixture(f"rand_{table_name}_{d}", edges, lambda s, sf: table(s, sf, table_name).select(F.col(key).cast("long").alias("vid"), F.lit("v").alias("tag")), sql, f"SELECT CAST({key} AS BIGINT) AS vid, 'v' AS tag FROM {table_name}")


def rand_part(d: int) -> Fixture:
    return _random("part", "p_partkey", d)


def rand_events(d: int) -> Fixture:
    return _random("events", "event_id", d)


def _lags(df: DataFrame, vid: str, order: list, keys: list[list]) -> DataFrame:
    out = None
    for by in keys:
        one = df.select(F.lag(vid).over(Window.partitionBy(*by).orderBy(*order)).alias("src"), F.col(vid).alias("dst")).where("src IS NOT NULL")
        out = one if out is None else out.union(one)
    return out.where("src <> dst").distinct()


def event_lag(limit: int | None = None) -> Fixture:
    """limit: events of smaller id only, where a full closure is wanted as truth; None: all."""
    cond = "true" if limit is None else f"event_id < {limit}"
    k_spark, k_duck = "get_json_object(props, '$.k')", "json_extract_string(props, '$.k')"

    def base(spark, sf):
        return table(spark, sf, "events").where(cond).select("event_id", "ts", "user_id", "event_type", F.expr("CAST(floor(value) AS LONG)").alias("fv"), F.expr(k_spark).alias("k"))

    def edges(spark, sf):
        return _lags(base(spark, sf), "event_id", ["ts", "event_id"], [["user_id"], ["k"], ["event_type", "fv"]])

    lag = lambda by: f"SELECT lag(event_id) OVER (PARTITION BY {by} ORDER BY ts, event_id) AS src, event_id AS dst FROM b"
    sql = f"WITH b AS (SELECT event_id, ts, user_id, event_type, floor(value) AS fv, {k_duck} AS k FROM events WHERE {cond}) SELECT DISTINCT src, dst FROM ({lag('user_id')} UNION ALL {lag('k')} UNION ALL {lag('event_type, fv')}) WHERE src IS NOT NULL"
    chains = lambda s, sf: base(s, sf).select(F.col("event_id").alias("vid"), F.col("user_id").alias("cid"), F.row_number().over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("oid"))
    chain_sql = f"SELECT event_id AS vid, user_id AS cid, CAST(row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS INTEGER) AS oid FROM events WHERE {cond}"
    return Fixture("event_lag", edges, lambda s, sf: base(s, sf).select(F.col("event_id").alias("vid"), F.col("event_type").alias("tag")), sql, f"SELECT event_id AS vid, event_type AS tag FROM events WHERE {cond}", chain_sql, chains)


def doc_lag() -> Fixture:
    def edges(spark, sf):
        base = table(spark, sf, "documents").select("doc_id", "source", "lang", F.expr("floor(n_chars / 50.0)").alias("a"), F.expr("floor(n_chars / 100.0)").alias("b"), F.expr("left(text, 4)").alias("c"))
        return _lags(base, "doc_id", ["doc_id"], [["source", "lang"], ["a"], ["lang", "b"], ["c"]])

    lag = lambda by: f"SELECT lag(doc_id) OVER (PARTITION BY {by} ORDER BY doc_id) AS src, doc_id AS dst FROM b"
    sql = f"WITH b AS (SELECT doc_id, source, lang, floor(n_chars / 50.0) AS a, floor(n_chars / 100.0) AS b, left(text, 4) AS c FROM documents) SELECT DISTINCT src, dst FROM ({' UNION ALL '.join(map(lag, ('source, lang', 'a', 'lang, b', 'c')))}) WHERE src IS NOT NULL"
    chains = lambda s, sf: table(s, sf, "documents").select(F.col("doc_id").alias("vid"), (F.crc32(F.concat_ws("/", "source", "lang"))).alias("cid"), F.row_number().over(Window.partitionBy("source", "lang").orderBy("doc_id")).alias("oid"))
    return Fixture("doc_lag", edges, lambda s, sf: table(s, sf, "documents").select(F.col("doc_id").alias("vid"), F.col("lang").alias("tag")), sql, "SELECT doc_id AS vid, lang AS tag FROM documents", None, chains)


def conv_turns(by_place: bool = False, longer: bool = False) -> Fixture:
    """The natural chains are the conversations; by_place: the turns of one role and number instead, which are few chains however many conversations;
    longer: each turn on the longer of the two, so that a few conversations of many turns don't make as many chains of a few turns each."""
    vid = "conv_id * 100 + turn"

    def base(spark, sf):
        return table(spark, sf, "conversations").select("conv_id", "turn", "role", F.expr(vid).alias("vid"))

    def edges(spark, sf):
        return _lags(base(spark, sf), "vid", ["vid"], [["conv_id"], ["role", "turn"]])

    sql = f"""WITH b AS (SELECT conv_id, turn, role, {vid} AS vid FROM conversations) SELECT DISTINCT src, dst FROM (
      SELECT lag(vid) OVER (PARTITION BY conv_id ORDER BY turn) AS src, vid AS dst FROM b UNION ALL SELECT lag(vid) OVER (PARTITION BY role, turn ORDER BY conv_id) AS src, vid AS dst FROM b) WHERE src IS NOT NULL"""
    chains = lambda s, sf: base(s, sf).select("vid", F.col("conv_id").alias("cid"), F.row_number().over(Window.partitionBy("conv_id").orderBy("turn")).alias("oid"))
    chain_sql = f"SELECT {vid} AS vid, conv_id AS cid, CAST(row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS INTEGER) AS oid FROM conversations"
    if by_place:
        # a chain's id is the smallest vid in it; a vid that stands on several is kept on the first
        named = lambda s, sf: base(s, sf).withColumn("cid", F.min("vid").over(Window.partitionBy("role", "turn"))).groupBy("vid").agg(F.min("cid").alias("cid"))
        chains, chain_sql = lambda s, sf: named(s, sf).withColumn("oid", F.row_number().over(Window.partitionBy("cid").orderBy("vid"))), None
    if longer:
        # an even id is that of a place, an odd one that of a conversation; a vid that stands on several chains is kept on the longest
        def chains(spark, sf):
            turns = base(spark, sf)
            of = lambda by, odd: turns.groupBy(*by).agg(F.struct(F.count("*").alias("n"), (-2 * F.min("vid") - odd).alias("key")).alias("x"))
            at = [turns.join(of(by, odd), by).select("vid", "x") for odd, by in enumerate((["role", "turn"], ["conv_id"]))]
            named = at[0].union(at[1]).groupBy("vid").agg((-F.max("x")["key"]).alias("cid"))
            return named.withColumn("oid", F.row_number().over(Window.partitionBy("cid").orderBy("vid")))

        chain_sql = None
    return Fixture("conv_turns", edges, lambda s, sf: base(s, sf).select("vid", F.col("role").alias("tag")), sql, f"SELECT {vid} AS vid, role AS tag FROM conversations", chain_sql, chains)


def order_classes() -> Fixture:
    """Classes of all orders by priority, status and year, each from the one before it in its priority and status, in its priority, and in its status.

    The chains are those of one priority and status. The graph has a few hundred vertices whatever the number of orders.
    """
    year, place = "year(o_orderdate) - 1990", "CAST(left(o_orderpriority, 1) AS BIGINT) * 1000 + ascii(o_orderstatus)"

    def base(spark, sf):
        orders = table(spark, sf, "orders").select(F.expr(f"CAST({year} AS BIGINT)").alias("y"), F.expr(place).alias("cid"), "o_orderpriority", "o_orderstatus").distinct()
        return orders.withColumn("vid", F.expr("y * 100000 + cid"))

    def edges(spark, sf):
        return _lags(base(spark, sf), "vid", ["vid"], [["cid"], ["o_orderpriority"], ["o_orderstatus"]])

    cte = f"WITH b AS (SELECT y * 100000 + cid AS vid, * FROM (SELECT DISTINCT CAST({year} AS BIGINT) AS y, {place} AS cid, o_orderpriority, o_orderstatus FROM orders))"
    lag = lambda by: f"SELECT lag(vid) OVER (PARTITION BY {by} ORDER BY vid) AS src, vid AS dst FROM b"
    sql = f"{cte} SELECT DISTINCT src, dst FROM ({' UNION ALL '.join(map(lag, ('cid', 'o_orderpriority', 'o_orderstatus')))}) WHERE src IS NOT NULL"
    chains = lambda s, sf: base(s, sf).select("vid", "cid", F.row_number().over(Window.partitionBy("cid").orderBy("y")).alias("oid"))
    chain_sql = f"{cte} SELECT vid, cid, CAST(row_number() OVER (PARTITION BY cid ORDER BY y) AS INTEGER) AS oid FROM b"
    return Fixture("order_classes", edges, lambda s, sf: base(s, sf).select("vid", F.col("o_orderstatus").alias("tag")), sql, f"{cte} SELECT vid, o_orderstatus AS tag FROM b", chain_sql, chains)


_LATTICE = [("t", "tb"), ("b", "tb"), ("b", "bs"), ("s", "bs"), ("tb", "tbs"), ("bs", "tbs"), ("tbs", "p")]


def part_lattice() -> Fixture:
    """Vertex ids are dense ranks within a grouping set plus the layer; ranks come from distinct keys, which are few."""
    parts = {"t": ["p_type"], "b": ["p_brand"], "s": ["p_size"], "tb": ["p_type", "p_brand"], "bs": ["p_brand", "p_size"], "tbs": ["p_type", "p_brand", "p_size"]}
    # a group's id is the smallest p_partkey in it: no global ranking is needed
    layer = {k: i + 1 for i, k in enumerate([*parts, "p"])}

    def keyed(spark, sf):
        df = table(spark, sf, "part").select("p_partkey", "p_type", "p_brand", "p_size")
        out = df.withColumn("p", F.col("p_partkey") + layer["p"] * LAYER)
        for k, by in parts.items():
            out = out.withColumn(k, F.min("p_partkey").over(Window.partitionBy(*by)) + layer[k] * LAYER)
        return out

    def edges(spark, sf):
        df = keyed(spark, sf)
        return df.select(F.explode(F.array(*[F.struct(F.col(a).alias("src"), F.col(b).alias("dst")) for a, b in _LATTICE])).alias("e")).select("e.*").distinct()

    def vertices(spark, sf):
        df = keyed(spark, sf)
        return df.select(F.explode(F.array(*[F.struct(F.col(k).alias("vid"), F.lit(k).alias("tag")) for k in layer])).alias("v")).select("v.*").distinct()

    keys = ", ".join(f"min(p_partkey) OVER (PARTITION BY {', '.join(by)}) + {layer[k] * LAYER} AS {k}" for k, by in parts.items())
    cte = f"WITH k AS (SELECT p_partkey + {layer['p'] * LAYER} AS p, {keys} FROM part)"
    sql = f"{cte} {' UNION '.join(f'SELECT {a} AS src, {b} AS dst FROM k' for a, b in _LATTICE)}"
    vertex_sql = f"{cte} {' UNION '.join(f"SELECT {k} AS vid, '{k}' AS tag FROM k" for k in layer)}"
    return Fixture("part_lattice", edges, vertices, sql, vertex_sql)


def commerce_layers() -> Fixture:
    """region -> nation -> customer -> order -> part -> supplier."""
    steps = [
        ("nation", "n_regionkey", 1, "n_nationkey", 2), ("customer", "c_nationkey", 2, "c_custkey", 3), ("orders", "o_custkey", 3, "o_orderkey", 4),
        ("lineitem", "l_orderkey", 4, "l_partkey", 5), ("lineitem", "l_partkey", 5, "l_suppkey", 6),
    ]
    tags = [("region", "r_regionkey", 1), ("nation", "n_nationkey", 2), ("customer", "c_custkey", 3), ("orders", "o_orderkey", 4), ("part", "p_partkey", 5), ("supplier", "s_suppkey", 6)]

    def edges(spark, sf):
        out = None
        for name, a, la, b, lb in steps:
            one = table(spark, sf, name).select((F.col(a).cast("long") + la * LAYER).alias("src"), (F.col(b).cast("long") + lb * LAYER).alias("dst"))
            out = one if out is None else out.union(one)
        return out.distinct()

    def vertices(spark, sf):
        out = None
        for name, key, layer in tags:
            one = table(spark, sf, name).select((F.col(key).cast("long") + layer * LAYER).alias("vid"), F.lit(name).alias("tag"))
            out = one if out is None else out.union(one)
        return out

    sql = " UNION ".join(f"SELECT CAST({a} AS BIGINT) + {la * LAYER} AS src, CAST({b} AS BIGINT) + {lb * LAYER} AS dst FROM {name}" for name, a, la, b, lb in steps)
    vertex_sql = " UNION ALL ".join(f"SELECT CAST({key} AS BIGINT) + {layer * LAYER} AS vid, '{name}' AS tag FROM {name}" for name, key, layer in tags)
    return Fixture("commerce_layers", edges, vertices, sql, vertex_sql)


def href_digraph() -> Fixture:
    """Site-relative link targets that follow each other on a page; cyclic. A target's id is its crc32."""
    found = "regexp_extract_all(html, 'href=\"(/[^\"]*)\"', 1)"

    def pairs(spark, sf):
        links = table(spark, sf, "pages").select(F.expr(found).alias("h")).where("size(h) > 1")
        return links.select(F.explode(F.expr("transform(sequence(1, size(h) - 1), i -> struct(element_at(h, i) AS a, element_at(h, i + 1) AS b))")).alias("e")).select("e.*").where("a <> b").distinct()

    def edges(spark, sf):
        return pairs(spark, sf).select(F.crc32("a").alias("src"), F.crc32("b").alias("dst")).distinct()

    def vertices(spark, sf):
        e = pairs(spark, sf)
        return e.select("a").union(e.select("b")).distinct().select(F.crc32("a").alias("vid"), F.lit("href").alias("tag"))

    # the oracle names targets by their first eight md5 digits, as it has no crc32; both name a component by its least path
    sql = "WITH h AS (SELECT regexp_extract_all(html, 'href=\"(/[^\"]*)\"', 1) AS h FROM pages) SELECT DISTINCT a AS src, b AS dst FROM (SELECT unnest(h[1:len(h) - 1]) AS a, unnest(h[2:]) AS b FROM h WHERE len(h) > 1) WHERE a <> b"
    return Fixture("href_digraph", edges, vertices, sql, "")


def href_pairs(spark: SparkSession, sf: str) -> DataFrame:
    """The link digraph by path, (src string, dst string)."""
    found = "regexp_extract_all(html, 'href=\"(/[^\"]*)\"', 1)"
    links = table(spark, sf, "pages").select(F.expr(found).alias("h")).where("size(h) > 1")
    return links.select(F.explode(F.expr("transform(sequence(1, size(h) - 1), i -> struct(element_at(h, i) AS src, element_at(h, i + 1) AS dst))")).alias("e")).select("e.*").where("src <> dst").distinct()


#: Vectors of a block: a task compares two blocks at once.
VECTORS = 2048


def _nearest_in_blocks(k: int):
    """src, dst: for each vector of two blocks the earlier ones of the other block that may be among its k most similar, however products are summed and rounded."""
    import numpy as np
    import pyarrow as pa

    def run(rows: pa.Table) -> pa.Table:
        ids, own = rows.column("vec_id").to_numpy(), rows.column("own").to_numpy()
        vectors = rows.column("embedding").combine_chunks().flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(ids), -1)
        norm = np.sqrt((vectors * vectors).sum(axis=1))
        src, dst = [ids[:0]], [ids[:0]]
        blocks = np.unique(own).tolist()
        one = blocks[0] == rows.column("x")[0].as_py() == rows.column("y")[0].as_py()
        for p, q in [(0, 0)] if one else [(0, 1), (1, 0)] if len(blocks) == 2 else []:
            i, j = np.flatnonzero(own == blocks[p]), np.flatnonzero(own == blocks[q])
            score = vectors[i] @ vectors[j].T / norm[i][:, None]
            score[ids[i][:, None] >= ids[j]] = -np.inf
            off = ((1e-9 + 1e-12 * norm[i][:, None] * norm[j]) / norm[i][:, None]).astype(np.float64)  # dots are rounded to 9 places
            least = np.partition(score - off, len(i) - k, axis=0)[len(i) - k] if len(i) > k else np.full(len(j), -np.inf)
            at, to = np.nonzero((score + off >= least) & (score > -np.inf))
            src.append(ids[i[at]])
            dst.append(ids[j[to]])
        return pa.table({"src": np.concatenate(src), "dst": np.concatenate(dst)})

    return run


def embed_knn(k: int = 11) -> Fixture:
    """Each vector from its k most similar earlier ones. All pairs are compared by products of blocks, and what may be among the k exactly; vectors that aren't d finite numbers by joins."""
    dot = "aggregate(zip_with(a.embedding, b.embedding, (x, y) -> CAST(x AS DOUBLE) * CAST(y AS DOUBLE)), 0D, (s, x) -> s + x)"

    def edges(spark, sf):
        v = table(spark, sf, "embeddings").select(F.col("vec_id").cast("long").alias("vec_id"), "embedding").where("vec_id IS NOT NULL")
        known = v.agg(F.count("*").alias("n"), F.max(F.size("embedding")).alias("d")).first()
        blocks = max(1, -(-known["n"] // VECTORS))
        # from 1e-6 to 1e6, so that no square is lost
        whole = f"coalesce(size(embedding) = {known['d'] or 0} AND size(embedding) > 0 AND forall(embedding, x -> x IS NOT NULL AND abs(x) < 1e6) AND exists(embedding, x -> abs(x) > 1e-6), false)"
        good, odd = v.where(whole), v.where(f"NOT {whole}").select("vec_id")
        own = good.withColumn("own", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int"))
        dealt = own.withColumn("other", F.explode(F.expr(f"sequence(0, {blocks - 1})"))).select("vec_id", "embedding", "own", F.least("own", "other").alias("x"), F.greatest("own", "other").alias("y"))
        pairs = dealt.groupBy("x", "y").applyInArrow(_nearest_in_blocks(k), "src long, dst long")
        ids = v.select("vec_id").distinct()
        rest = ids.alias("a").join(odd.distinct().alias("b"), F.expr("a.vec_id <> b.vec_id")).select(F.least("a.vec_id", "b.vec_id").alias("src"), F.greatest("a.vec_id", "b.vec_id").alias("dst"))
        met = pairs.union(rest).distinct().join(v.select(F.col("vec_id").alias("src"), F.col("embedding").alias("e")), "src").join(v.select(F.col("vec_id").alias("dst"), F.col("embedding").alias("f")), "dst")
        both = met.select("src", "dst", F.struct(F.col("e").alias("embedding")).alias("a"), F.struct(F.col("f").alias("embedding")).alias("b"))
        near = both.select("src", "dst", F.expr(f"round({dot}, 9)").alias("s"), F.expr("aggregate(a.embedding, 0D, (s, x) -> s + CAST(x AS DOUBLE) * x)").alias("n"))
        rank = Window.partitionBy("dst").orderBy(F.expr("s / sqrt(n)").desc(), "src")
        return near.withColumn("r", F.row_number().over(rank)).where(F.col("r") <= k).select("src", "dst")

    return Fixture("embed_knn", edges, lambda s, sf: table(s, sf, "embeddings").select(F.col("vec_id").alias("vid"), F.col("label").cast("string").alias("tag")), "", "")


def bench_passages() -> Fixture:
    """Documents linked as in doc_lag, and benchmark items to the documents that contain them; tags from labels."""
    item = 7 * LAYER
    base = doc_lag()

    def edges(spark, sf):
        docs, items = table(spark, sf, "documents"), table(spark, sf, "benchmark")
        # a word between two others stands whole in any text that contains the passage: the longest such word joins them, and containment is
        # checked on these only; the few items without one meet all documents
        inner = r"filter(slice(split(text, '\\s+'), 2, greatest(size(split(text, '\\s+')) - 2, 0)), x -> x <> '')"
        passages = items.select("item_id", F.col("text").alias("passage"), F.expr(f"array_max(transform({inner}, x -> struct(length(x) AS n, x AS w))).w").alias("w")).where("passage IS NOT NULL")
        words = docs.select("doc_id", "text", F.explode(F.array_distinct(F.split("text", r"\s+"))).alias("w"))
        met = words.join(passages.where("w IS NOT NULL"), "w").where("contains(text, passage)").select("item_id", "doc_id")
        short = docs.join(F.broadcast(passages.where("w IS NULL")), F.expr("contains(text, passage)")).select("item_id", "doc_id")
        return base.edges(spark, sf).union(met.union(short).select((F.col("item_id") + item).alias("src"), F.col("doc_id").alias("dst")).distinct())

    def vertices(spark, sf):
        tags = table(spark, sf, "labels").select("doc_id", F.expr("CASE WHEN toxic = 1 THEN 'toxic' WHEN quality = 1 THEN 'good' ELSE 'plain' END").alias("tag"))
        docs = table(spark, sf, "documents").select("doc_id").join(tags, "doc_id", "left").select(F.col("doc_id").alias("vid"), F.coalesce("tag", F.lit("none")).alias("tag"))
        return docs.union(table(spark, sf, "benchmark").select((F.col("item_id") + item).alias("vid"), F.lit("item").alias("tag")))

    sql = f"SELECT src, dst FROM ({base.sql}) UNION SELECT item_id + {item} AS src, doc_id AS dst FROM documents d JOIN benchmark b ON contains(d.text, b.text)"
    vertex_sql = f"SELECT d.doc_id AS vid, CASE WHEN toxic = 1 THEN 'toxic' WHEN quality = 1 THEN 'good' WHEN quality = 0 THEN 'plain' ELSE 'none' END AS tag FROM documents d LEFT JOIN labels l USING (doc_id) UNION ALL SELECT item_id + {item}, 'item' FROM benchmark"
    return Fixture("bench_passages", edges, vertices, sql, vertex_sql)


CLOSURE = "t AS (SELECT src, dst FROM e UNION SELECT t.src, e.dst FROM t JOIN e ON t.dst = e.src)"


def closure_cte(fixture: Fixture) -> str:
    """WITH RECURSIVE e, t: edges and closure."""
    return f"WITH RECURSIVE e AS ({fixture.sql}), {CLOSURE}"


def by_name(name: str) -> Fixture:
    """conv_turns, rand_part_4 and so on."""
    if name.startswith("rand_"):
        _, which, d = name.split("_")
        return (rand_part if which == "part" else rand_events)(int(d))
    return {"conv_turns": conv_turns, "order_classes": order_classes, "event_lag": event_lag, "doc_lag": doc_lag, "part_lattice": part_lattice, "commerce_layers": commerce_layers, "href_digraph": href_digraph, "embed_knn": embed_knn, "bench_passages": bench_passages}[name]()
