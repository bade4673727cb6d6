"""Every registered query of the engine and, where SQL can say the same, its oracle."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chainrelay.baselines import covers, hub, search
from chainrelay.chains import build as chains
from chainrelay.chains.number import number_chains
from chainrelay.contour import build as contours
from chainrelay.contour import columns as by_columns
from chainrelay.contour import staircase
from chainrelay.contour.lookup import contour_lookup
from chainrelay.graph import condense, prepare, topo
from chainrelay.graph.closure import among, closure
from chainrelay.index import store
from chainrelay.labels import candidates as cand
from chainrelay.labels import cover, emit
from chainrelay.metrics import size
from chainrelay.ops import relational, udfs
from chainrelay.query import answer, sets
from chainrelay.schema import CELL
from chainrelay.session import alone, cut, once, shared_dir, table
from chainrelay.sources import edges as sources
from chainrelay.sources import queries as batches
from chainrelay.streaming import streams

#: Pairs of a batch.
PAIRS = 2000
#: Vertices up to which conversations are squared, scanned and looked up by joins.
SQUARED = 2000
#: Orders from this year on arrive later, for the index that grows.
LATE = 1999
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


class Setting:
    """One graph with what was built on it, each part once for a query."""

    def __init__(self, spark: SparkSession, sf: str, fixture: sources.Fixture, key: str, natural: bool = False, columns: Callable | None = None):
        """columns: chains whose reached columns make the closure, and by which the contour is made too; None: both by squaring."""
        self.spark, self.sf, self.f, self.key, self.natural, self.columns = spark, sf, fixture, (sf, key, natural), natural, columns

    def _once(self, name: str, build):
        return once(self.spark, (*self.key, name), build)

    edges = property(lambda s: s._once("edges", lambda: cut(s.f.edges(s.spark, s.sf))))
    vertices = property(lambda s: s._once("vertices", lambda: cut(s.f.vertices(s.spark, s.sf))))
    closure = property(lambda s: s._once("closure", lambda: closure(s.edges, "squaring") if s.columns is None else by_columns.closure_columns(s.edges, cut(s.columns(s.spark, s.sf)))))
    chain = property(lambda s: s._once("chain", lambda: cut(s.f.chains(s.spark, s.sf) if s.natural else chains.chains_greedy(s.vertices, s.edges))))
    contour = property(lambda s: s._once("contour", lambda: (contours.contour_squaring if s.columns is None else by_columns.contour_columns)(s.edges, s.chain)))
    frontier = property(lambda s: s._once("frontier", lambda: staircase.first_reach(s.closure, s.chain) if s.columns is None else by_columns.first_reach_columns(s.edges, s.chain)))
    topo = property(lambda s: s._once("topo", lambda: cut(topo.topo_levels(s.edges, s.vertices))))
    batch = property(lambda s: s._once("batch", lambda: cut(batches.query_batch(s.vertices, PAIRS))))

    def index(self, kind: str = "ranked", feasible: bool = True) -> store.Index:
        return self._once(f"index-{kind}-{feasible}", lambda: store.build(self.edges, self.chain, kind, feasible, self.contour))

    @property
    def candidates(self) -> DataFrame:
        return self._once("candidates", lambda: cut(cand.relay_candidates(self.contour)))

    @property
    def tree(self) -> covers.PathTree:
        reach = self.frontier if self.natural and self.columns is not None else None
        return self._once("tree", lambda: covers.pathtree_build(self.edges, self.chain if self.natural else cut(chains.chains_min(self.vertices, self.edges)), self.closure, reach))

    @property
    def pruned(self) -> tuple[DataFrame, DataFrame]:
        return self._once("pruned", lambda: tuple(map(cut, hub.hub_pruned(self.edges, self.vertices))) if self.columns is None else by_columns.hub_columns(self.edges, self.vertices))

    @property
    def hubs(self) -> tuple[DataFrame, DataFrame]:
        return self._once("hubs", lambda: tuple(map(cut, hub.hub_build(self.closure, self.vertices))))

    def differing(self, got: DataFrame) -> DataFrame:
        """Answers that the closure contradicts."""
        true = among(self.closure, got.select(F.col("u").alias("src"), F.col("v").alias("dst"))).select(F.col("src").alias("u"), F.col("dst").alias("v"), F.lit(True).alias("t"))
        both = got.join(true, ["u", "v"], "left")
        return both.where(F.col("reachable") != (F.coalesce("t", F.lit(False)) | (F.col("u") == F.col("v"))))


def small(spark, sf) -> Setting:
    """Classes of all orders: few vertices however many orders, for methods that are quadratic or worse."""
    return Setting(spark, sf, sources.order_classes(), "order_classes", natural=True)


def turns(spark, sf) -> Setting:
    """Chains are conversations: contour and closure grow with the square of these, so both are made by columns and not kept; the closure by fewer chains, which don't change it."""
    return Setting(spark, sf, T_F, "conv_turns", natural=True, columns=W_F.chains)


def places(spark, sf) -> Setting:
    """The same graph with a chain for each role and number of turn, for what needs labels or doesn't depend on the chains."""
    return Setting(spark, sf, P_F, "conv_places", natural=True, columns=W_F.chains)


def few(spark, sf) -> Setting:
    """The same graph on the longer chains, for results that are the same on any chains: contour and candidates of relays grow with these."""
    return Setting(spark, sf, W_F, "conv_longer", natural=True, columns=W_F.chains)


def lattice(spark, sf) -> Setting:
    return Setting(spark, sf, sources.part_lattice(), "part_lattice")


def documents(spark, sf) -> Setting:
    return Setting(spark, sf, sources.doc_lag(), "doc_lag", natural=True)


S_F, T_F, L_F, D_F = sources.order_classes(), sources.conv_turns(), sources.part_lattice(), sources.doc_lag()
P_F, W_F = sources.conv_turns(by_place=True), sources.conv_turns(longer=True)


def register(name: str, run: Callable, sql: str | None = None) -> None:
    QUERIES[name] = alone(run)
    if sql:
        SQL[name] = sql


def _squared(x: Setting, by_joins: Callable, by_column: Callable) -> DataFrame:
    """Joins of pairs with pairs, or of cells with places and windows over them, move far more than the graph: for graphs of up to SQUARED vertices; larger ones have the same result by columns."""
    return by_joins(x) if x.columns is None or x.vertices.count() <= SQUARED else by_column(x)


def checks(*names: str) -> str:
    return " UNION ALL ".join(f"SELECT '{n}' AS check, CAST(0 AS BIGINT) AS violations" for n in names)


def counted(*pairs: tuple[str, DataFrame]) -> DataFrame:
    return reduce(DataFrame.union, [df.agg(F.count("*").alias("violations")).select(F.lit(n).alias("check"), "violations") for n, df in pairs])


# ---- SQL of the shared parts
TRUTH = "SELECT q.qid, q.u, q.v, q.u = q.v OR t.src IS NOT NULL AS reachable FROM q LEFT JOIN t ON t.src = q.u AND t.dst = q.v"


def answers_sql(f: sources.Fixture) -> str:
    return f"{sources.closure_cte(f)}, q AS ({batches.batch_sql(f.vertex_sql, PAIRS)}) {TRUTH}"


def contour_cte(f: sources.Fixture) -> str:
    return f"""{sources.closure_cte(f)}, c AS ({f.chain_sql}),
    r AS (SELECT t.src AS p_vid, a.cid AS p_cid, a.oid AS p_oid, b.cid AS q_cid, min(b.oid) AS q_oid FROM t JOIN c a ON a.vid = t.src JOIN c b ON b.vid = t.dst WHERE a.cid <> b.cid GROUP BY ALL),
    s AS (SELECT *, min(q_oid) OVER (PARTITION BY p_cid, q_cid ORDER BY p_oid ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING) AS later FROM r),
    con AS (SELECT p_vid, p_cid, p_oid, c.vid AS q_vid, q_cid, q_oid FROM s JOIN c ON c.cid = q_cid AND c.oid = q_oid WHERE later IS NULL OR later > q_oid),
    ent AS (SELECT p_vid, q_cid AS relay, q_oid AS entry_oid FROM con UNION SELECT p_vid, p_cid, p_oid FROM con),
    ext AS (SELECT q_vid, p_cid AS relay, p_oid AS exit_oid FROM con UNION SELECT q_vid, q_cid, q_oid FROM con)"""


CELLS = ", ".join(CELL)
CON_S, CON_T = contour_cte(S_F), contour_cte(T_F)

# ---- graph preparation
register("edges_normalized", lambda s, d: prepare.normalize_edges(T_F.edges(s, d).union(T_F.edges(s, d)).union(T_F.edges(s, d).select("src", F.col("src").alias("dst")))), f"SELECT src, dst FROM ({T_F.sql})")
register("graph_profile", lambda s, d: prepare.density(lattice(s, d).vertices, lattice(s, d).edges), f"SELECT v AS vertices, e AS edges, round(e / v, 6) AS density FROM (SELECT count(*) AS v FROM ({L_F.vertex_sql})), (SELECT count(*) AS e FROM ({L_F.sql}))")
register("degree_profile", lambda s, d: prepare.degree_profile(lattice(s, d).edges), f"SELECT vid, CAST(sum(i) AS BIGINT) AS in_degree, CAST(sum(o) AS BIGINT) AS out_degree, CASE WHEN sum(i) = 0 THEN 'source' WHEN sum(o) = 0 THEN 'sink' ELSE 'inner' END AS role FROM (SELECT src AS vid, 0 AS i, 1 AS o FROM ({L_F.sql}) UNION ALL SELECT dst, 1, 0 FROM ({L_F.sql})) GROUP BY vid")
LEVELS = f"WITH RECURSIVE e AS ({L_F.sql}), v AS ({L_F.vertex_sql}), up AS (SELECT vid, 0 AS n FROM v UNION SELECT e.dst, n + 1 FROM up JOIN e ON e.src = vid), down AS (SELECT vid, 0 AS n FROM v UNION SELECT e.src, n + 1 FROM down JOIN e ON e.dst = vid)"
register("topo_levels", lambda s, d: lattice(s, d).topo, f"{LEVELS} SELECT vid, level, height FROM (SELECT vid, CAST(max(n) AS INTEGER) AS level FROM up GROUP BY vid) JOIN (SELECT vid, CAST(max(n) AS INTEGER) AS height FROM down GROUP BY vid) USING (vid)")
register("ordered_successors", lambda s, d: prepare.successors(lattice(s, d).edges, lattice(s, d).topo), f"{LEVELS} SELECT src, dst, CAST(row_number() OVER (PARTITION BY src ORDER BY level, dst) AS INTEGER) AS place FROM e JOIN (SELECT vid, max(n) AS level FROM up GROUP BY vid) ON vid = dst")
register("cycle_check", lambda s, d: counted(("acyclic", topo.cycle_edges(lattice(s, d).edges, lattice(s, d).vertices))), checks("acyclic"))


def _hrefs(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Paths with ids by rank, members (path, least path), and edges between components by least path."""

    def build():
        pairs = cut(sources.href_pairs(s, d))
        ids = cut(batches.ranked(pairs.select(F.col("src").alias("vid")).union(pairs.select("dst"))))
        a, b = ids.select(F.col("vid").alias("src"), F.col("r").alias("a")), ids.select(F.col("vid").alias("dst"), F.col("r").alias("b"))
        scc, dag = condense.condense(pairs.join(a, "src").join(b, "dst").select(F.col("a").alias("src"), F.col("b").alias("dst")))
        name = lambda c: ids.select(F.col("r").alias(c), F.col("vid").alias(f"{c}_path"))
        members = scc.join(name("vid"), "vid").join(name("comp"), "comp").select(F.col("vid_path").alias("path"), F.col("comp_path").alias("comp"))
        between = dag.join(name("src"), "src").join(name("dst"), "dst").select(F.col("src_path").alias("src"), F.col("dst_path").alias("dst"))
        return cut(members), cut(between)

    return once(s, (d, "hrefs"), build)


H_SQL = f"WITH RECURSIVE e AS ({sources.href_digraph().sql}), {sources.CLOSURE}, v AS (SELECT src AS path FROM e UNION SELECT dst FROM e), m AS (SELECT v.path, least(v.path, coalesce(min(a.dst), v.path)) AS comp FROM v LEFT JOIN (SELECT a.src, a.dst FROM t a JOIN t b ON a.src = b.dst AND a.dst = b.src) a ON a.src = v.path GROUP BY v.path)"
register("scc_members", lambda s, d: _hrefs(s, d)[0], f"{H_SQL} SELECT path, comp FROM m")
register("dag_of_scc", lambda s, d: _hrefs(s, d)[1], f"{H_SQL} SELECT DISTINCT a.comp AS src, b.comp AS dst FROM e JOIN m a ON a.path = src JOIN m b ON b.path = dst WHERE a.comp <> b.comp")

# ---- chains
CHAIN_CHECKS = ("disjoint", "covering", "gap_free", "reachable")
register("chains_greedy", lambda s, d: chains.check_chains(chains.chains_greedy(turns(s, d).vertices, turns(s, d).edges), turns(s, d).vertices, turns(s, d).closure), checks(*CHAIN_CHECKS))
register("chains_closure", lambda s, d: chains.check_chains(chains.chains_greedy(small(s, d).vertices, small(s, d).closure), small(s, d).vertices, small(s, d).closure), checks(*CHAIN_CHECKS))


def _narrower(one: DataFrame, other: DataFrame) -> DataFrame:
    """A row if `one` has more chains than `other`."""
    n = lambda c, k: c.agg(F.countDistinct("cid").alias(k))
    return n(one, "a").join(F.broadcast(n(other, "b"))).where("a > b")


def _min_path(s, d):
    x = lattice(s, d)
    got = once(s, (d, "min_path"), lambda: cut(chains.chains_min(x.vertices, x.edges)))
    return chains.check_chains(got, x.vertices, x.closure).union(counted(("no_wider_than_greedy", _narrower(got, chains.chains_greedy(x.vertices, x.edges)))))


def _min_chain(s, d):
    x = lattice(s, d)
    got = once(s, (d, "min_chain"), lambda: cut(chains.chains_min(x.vertices, x.closure)))
    anti = once(s, (d, "antichain"), lambda: cut(chains.largest_antichain(x.vertices, x.closure)))
    inside = x.closure.join(anti.select(F.col("vid").alias("src")), "src", "left_semi").join(anti.select(F.col("vid").alias("dst")), "dst", "left_semi")
    gap = got.agg(F.countDistinct("cid").alias("a")).join(F.broadcast(anti.agg(F.count("*").alias("b")))).where("a <> b")
    return chains.check_chains(got, x.vertices, x.closure).union(counted(("antichain", inside), ("width_is_antichain", gap)))


register("width_min_path", _min_path, checks(*CHAIN_CHECKS, "no_wider_than_greedy"))
register("width_min_chain", _min_chain, checks(*CHAIN_CHECKS, "antichain", "width_is_antichain"))
register("chains_events_user", lambda s, d: chains.chains_by_key(table(s, d, "events"), "event_id", "user_id", "ts"), "SELECT event_id AS vid, user_id AS cid, CAST(row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS INTEGER) AS oid FROM events")
register("chains_conversations", lambda s, d: T_F.chains(s, d), T_F.chain_sql)


def _numbered(s, d):
    links = turns(s, d).chain.alias("a").join(turns(s, d).chain.alias("b"), F.expr("a.cid = b.cid AND b.oid = a.oid + 1")).select(F.col("a.vid").alias("a"), F.col("b.vid").alias("b"))
    return number_chains(turns(s, d).vertices, links)


register("chain_numbering", _numbered, f"SELECT vid, min(vid) OVER (PARTITION BY cid) AS cid, oid FROM ({T_F.chain_sql})")
register("chains_valid", lambda s, d: chains.check_chains(turns(s, d).chain, turns(s, d).vertices, turns(s, d).closure), checks(*CHAIN_CHECKS))
register("chain_stats", lambda s, d: chains.chain_stats(T_F.chains(s, d)), f"SELECT length, count(*) AS chains FROM (SELECT cid, count(*) AS length FROM ({T_F.chain_sql}) GROUP BY cid) GROUP BY length")
register("chains_trivial", lambda s, d: chains.chains_trivial(T_F.vertices(s, d)), f"SELECT vid, vid AS cid, CAST(1 AS INTEGER) AS oid FROM ({T_F.vertex_sql})")

# ---- contour
register("first_reach", lambda s, d: turns(s, d).frontier, f"{CON_T} SELECT p_vid AS vid, q_cid AS relay, q_oid AS entry_oid FROM r")
register("contour_from_closure", lambda s, d: _squared(turns(s, d), lambda x: staircase.contour_from_frontier(x.frontier, x.chain), lambda x: x.contour), f"{CON_T} SELECT {CELLS} FROM con")
register("contour_squaring", lambda s, d: _squared(turns(s, d), lambda x: contours.contour_squaring(x.edges, x.chain), lambda x: x.contour), f"{CON_T} SELECT {CELLS} FROM con")
register("contour_levels", lambda s, d: contours.contour_levels(small(s, d).edges, small(s, d).chain, small(s, d).topo), f"{CON_S} SELECT {CELLS} FROM con")
register("contour_sibling_prune", lambda s, d: contours.contour_levels(small(s, d).edges, small(s, d).chain, small(s, d).topo, True), f"{CON_S} SELECT {CELLS} FROM con")
register("contour_lookup", lambda s, d: _squared(turns(s, d), lambda x: contour_lookup(x.chain, x.contour).select("vid", "relay", "entry_oid", "entry_vid"), lambda x: by_columns.lookup_columns(x.edges, x.chain)), f"{CON_T} SELECT p_vid AS vid, q_cid AS relay, q_oid AS entry_oid, c.vid AS entry_vid FROM r JOIN c ON c.cid = q_cid AND c.oid = q_oid")
register("contour_heads", lambda s, d: staircase.contour_heads(turns(s, d).contour), f"{CON_T} SELECT p_cid, q_cid, p_vid, p_oid, q_vid, q_oid FROM con QUALIFY row_number() OVER (PARTITION BY p_cid, q_cid ORDER BY q_oid) = 1")
register(
    "dominated_pairs",
    lambda s, d: staircase.located(small(s, d).closure, small(s, d).chain).alias("x").join(small(s, d).contour.alias("y"), F.expr("x.p_cid = y.p_cid AND x.q_cid = y.q_cid")).where(staircase.dominates(F.col("y.p_oid"), F.col("y.q_oid"), F.col("x.p_oid"), F.col("x.q_oid"))).select(F.col("x.p_vid"), F.col("x.q_vid")).distinct(),
    f"{CON_S} SELECT src AS p_vid, dst AS q_vid FROM t JOIN c a ON a.vid = src JOIN c b ON b.vid = dst WHERE a.cid <> b.cid",
)
register("closure_from_contour", lambda s, d: contours.closure_from_contour(few(s, d).contour, few(s, d).chain), f"{sources.closure_cte(T_F)} SELECT src, dst FROM t")
register("reach_contour", lambda s, d: answer.reach_by_contour(places(s, d).batch, places(s, d).contour, places(s, d).chain), answers_sql(T_F))
register("contour_staircase", lambda s, d: staircase.check_staircase(few(s, d).contour, few(s, d).closure), checks("strict", "between_chains", "reachable"))
register(
    "contour_segments", lambda s, d: _squared(turns(s, d), lambda x: staircase.contour_segments(x.contour, x.chain), lambda x: by_columns.segments_columns(x.edges, x.chain)),
    f"""{CON_T} SELECT 'out' AS side, p_cid AS cid, q_cid AS other_cid, lag(p_oid, 1, 0) OVER (PARTITION BY p_cid, q_cid ORDER BY p_oid) + 1 AS lo, p_oid AS hi, q_oid AS oid FROM con
    UNION ALL SELECT 'in', q_cid, p_cid, q_oid, coalesce(lead(q_oid) OVER (PARTITION BY p_cid, q_cid ORDER BY p_oid) - 1, z.n), p_oid FROM con JOIN (SELECT cid, max(oid) AS n FROM c GROUP BY cid) z ON z.cid = q_cid""",
)
register("pair_graph", lambda s, d: staircase.pair_graph(turns(s, d).contour, turns(s, d).chain, 1, 2), f"{CON_T} SELECT vid AS src, nxt AS dst FROM (SELECT vid, lead(vid) OVER (PARTITION BY cid ORDER BY oid) AS nxt FROM c WHERE cid IN (1, 2)) WHERE nxt IS NOT NULL UNION ALL SELECT p_vid, q_vid FROM con WHERE p_cid = 1 AND q_cid = 2")
register("contour_incremental", lambda s, d: _incremental(s, d), f"{CON_S} SELECT {CELLS} FROM con")


def _incremental(s, d):
    """The classes of the last years arrive later; the grown contour is that of all."""
    x, last = small(s, d), (LATE - 1990) * 100_000
    old_e, new_e = x.edges.where(F.col("dst") < last), x.edges.where(F.col("dst") >= last)
    old_c, new_c = x.chain.where(F.col("vid") < last), x.chain.where(F.col("vid") >= last)
    return streams.grow_contour(contours.contour_squaring(old_e, old_c), old_c, new_c, new_e)


# ---- labels
register("anchors", lambda s, d: cand.anchors(turns(s, d).contour), f"{CON_T} SELECT 'out' AS side, p_vid AS vid FROM con UNION SELECT 'in', q_vid FROM con")
register("relay_vertices", lambda s, d: cand.relay_vertices(small(s, d).contour), f"{CON_S} SELECT relay, 'out' AS side, p_vid AS vid FROM ent UNION SELECT relay, 'in', q_vid FROM ext")
CANDS = "SELECT relay, con.p_vid, con.q_vid, entry_oid, exit_oid FROM con JOIN ent USING (p_vid) JOIN ext USING (q_vid, relay)"
register("relay_candidates", lambda s, d: small(s, d).candidates, f"{CON_S} {CANDS} WHERE entry_oid <= exit_oid")
register("relay_candidates_printed", lambda s, d: cand.relay_candidates(small(s, d).contour, feasible=False), f"{CON_S} {CANDS}")
register("relay_join", lambda s, d: cand.relay_join(cand.entries(small(s, d).contour).withColumnRenamed("p_vid", "vid"), cand.exits(small(s, d).contour).withColumnRenamed("q_vid", "vid")), f"{CON_S} SELECT relay, p_vid AS u, q_vid AS v FROM ent JOIN ext USING (relay) WHERE entry_oid <= exit_oid")
register("relay_ratio", lambda s, d: cover.relay_ratio(small(s, d).candidates), f"{CON_S} SELECT relay, count(*) AS covered, count(DISTINCT p_vid) + count(DISTINCT q_vid) AS weight, round(count(*) / (count(DISTINCT p_vid) + count(DISTINCT q_vid)), 9) AS ratio FROM ({CANDS} WHERE entry_oid <= exit_oid) GROUP BY relay")
LABEL_CHECKS = ("entry_sound", "exit_sound", "entry_unique", "exit_unique", "entry_in_contour", "exit_in_contour", "entry_monotone", "exit_monotone", "covered")


def _sound(setting, kind):
    def run(s, d):
        x = setting(s, d)
        i = x.index(kind)
        return emit.check_labels(i.label_out, i.label_in, i.contour, i.chain, x.closure)

    return run


register("labels_sound", _sound(places, "ranked"), checks(*LABEL_CHECKS))
register("cover_ranked", _sound(small, "ranked"), checks(*LABEL_CHECKS))
register("cover_batched", _sound(small, "batched"), checks(*LABEL_CHECKS))
register("cover_basic", _sound(small, "basic-peel"), checks(*LABEL_CHECKS))
register("cover_basic_exact", _sound(small, "basic-exact"), checks(*LABEL_CHECKS))
register("cover_basic_core", _sound(small, "basic-core"), checks(*LABEL_CHECKS))
register("cover_complete", lambda s, d: counted(("covered", emit.uncovered(few(s, d).contour, few(s, d).index().label_out, few(s, d).index().label_in, few(s, d).chain))), checks("covered"))
register("label_unique", lambda s, d: counted(*[(k, x.groupBy("vid", "relay").count().where("count > 1")) for k, x in (("out", places(s, d).index().label_out), ("in", places(s, d).index().label_in))]), checks("out", "in"))


def _densities(edges: DataFrame) -> DataFrame:
    return edges.groupBy("relay").agg((F.count("*") / (F.countDistinct("p_vid") + F.countDistinct("q_vid"))).alias("density"))


def _half(how: str):
    """Relays in which a method's density isn't between half of and the whole of the exact one."""

    def run(s, d):
        c = small(s, d).candidates
        best = _densities(once(s, (d, "densest"), lambda: cut(cover.densest(c, "exact")))).withColumnRenamed("density", "best")
        got = {"peel": lambda: cover.densest(c, "peel"), "core": lambda: cover.top_core(c).select("relay", "p_vid", "q_vid"), "batch": lambda: cover.densest_batch_peel(c)}[how]()
        both = best.join(_densities(got), "relay", "left")
        return counted(("half_at_least", both.where(F.coalesce("density", F.lit(0.0)) * (2.2 if how == "batch" else 2) + 1e-9 < F.col("best"))), ("best_at_most", both.where("density > best + 1e-9")))

    return run


register("densest_peel", _half("peel"), checks("half_at_least", "best_at_most"))
register("densest_batch_peel", _half("batch"), checks("half_at_least", "best_at_most"))
register("half_density", _half("core"), checks("half_at_least", "best_at_most"))


def _exact(s, d):
    """The exact subgraphs are no less dense than the whole relay graphs, and made of their pairs."""
    c = small(s, d).candidates
    got = once(s, (d, "densest"), lambda: cut(cover.densest(c, "exact")))
    both = _densities(got).join(_densities(c).withColumnRenamed("density", "whole"), "relay", "right")
    return counted(("dense", both.where("density IS NULL OR density < whole - 1e-9")), ("subset", got.join(c, ["relay", "p_vid", "q_vid"], "left_anti")))


register("densest_exact", _exact, checks("dense", "subset"))


def _cores(s, d):
    """Cores by peeling in tasks and by rounds of joins are the same, and each vertex has core many neighbours of its core or more."""
    c = small(s, d).candidates
    one, two = cover.core_numbers(c), cover.core_numbers_rounds(c)
    key = ["relay", "side", "vid"]
    apart = one.join(two.withColumnRenamed("core", "other"), key, "full").where("NOT (core <=> other)")
    p, q = one.where("side = 'out'").select("relay", F.col("vid").alias("p_vid"), F.col("core").alias("a")), one.where("side = 'in'").select("relay", F.col("vid").alias("q_vid"), F.col("core").alias("b"))
    near = c.join(p, ["relay", "p_vid"]).join(q, ["relay", "q_vid"])
    few = near.where("b >= a").groupBy("relay", "p_vid", "a").count().where("count < a")
    return counted(("same", apart), ("degree", few))


register("core_numbers", _cores, checks("same", "degree"))
register("top_core", lambda s, d: counted(("subset", cover.top_core(small(s, d).candidates).join(small(s, d).candidates, ["relay", "p_vid", "q_vid"], "left_anti")), ("every_relay", small(s, d).candidates.select("relay").distinct().join(cover.top_core(small(s, d).candidates), "relay", "left_anti"))), checks("subset", "every_relay"))


def _half_all(s, d):
    """The first top core of largest rank has half of the best density over all relay graphs at least."""
    c = small(s, d).candidates
    tops = cover.top_core(c)
    first = tops.groupBy("relay", "rank").agg((F.count("*") / (F.countDistinct("p_vid") + F.countDistinct("q_vid"))).alias("density")).agg(F.max_by("density", F.struct("rank", -F.col("relay"))).alias("got"))
    best = _densities(once(s, (d, "densest"), lambda: cut(cover.densest(c, "exact")))).agg(F.max("density").alias("best"))
    return counted(("half_of_all", first.join(F.broadcast(best)).where("2 * got + 1e-9 < best")))


register("half_density_all", _half_all, checks("half_of_all"))
register("cover_bound", lambda s, d: size.cover_bound(turns(s, d).contour))
register(
    "single_chain_labels", lambda s, d: emit.label_single_chain(small(s, d).closure, small(s, d).chain.where(F.col("cid") == _first_chain(s, d)).select("vid", "oid")),
    f"""{CON_S}, m AS (SELECT vid, oid FROM c WHERE cid = (SELECT min(cid) FROM c))
    SELECT 'out' AS side, src AS vid, min(oid) AS at FROM t JOIN m ON m.vid = dst WHERE src NOT IN (SELECT vid FROM m) GROUP BY src UNION ALL SELECT 'in', dst, max(oid) FROM t JOIN m ON m.vid = src WHERE dst NOT IN (SELECT vid FROM m) GROUP BY dst""",
)


def _first_chain(s, d) -> int:
    return small(s, d).chain.agg(F.min("cid")).first()[0]


def _cost_equal(s, d):
    """Stored labels are the ends of the chosen pairs that aren't on the relay, and no more than the weighted cost."""
    i = places(s, d).index()
    at = i.chain.select("vid", "cid")
    ends = i.selection.select(F.explode(F.array(F.struct(F.lit(0).alias("side"), F.col("p_vid").alias("vid")), F.struct(F.lit(1).alias("side"), F.col("q_vid").alias("vid")))).alias("x"), "relay").select("x.side", "x.vid", "relay").distinct().join(at, "vid").where("cid <> relay").select("side", "vid", "relay")
    kept = i.label_out.select(F.lit(0).alias("side"), "vid", "relay").union(i.label_in.select(F.lit(1), "vid", "relay"))
    both = emit.costs(i.selection, i.label_out, i.label_in).groupBy().pivot("metric", ["cost_weighted", "cost_explicit"]).agg(F.first("value"))
    return counted(("stored_is_chosen", ends.join(kept, ["side", "vid", "relay"], "left_anti").union(kept.join(ends, ["side", "vid", "relay"], "left_anti"))), ("explicit_at_most_weighted", both.where("cost_explicit > cost_weighted")))


register("label_cost_equal", _cost_equal, checks("stored_is_chosen", "explicit_at_most_weighted"))

# ---- answers
for _name, _run in {
    "reach_scan_turns": lambda s, d: answer.reach_scan(places(s, d).batch, places(s, d).index()),
    "reach_segment_turns": lambda s, d: answer.reach_segment(places(s, d).batch, places(s, d).index()),
    "reach_segment_udf": lambda s, d: answer.reach_segment_sorted(places(s, d).batch, places(s, d).index()),
    "reach_auto": lambda s, d: answer.chosen(places(s, d).batch, places(s, d).index()),
    "reach_dfs": lambda s, d: search.reach_dfs(places(s, d).batch, places(s, d).edges),
    "reach_hub_fast": lambda s, d: hub.reach_hub(places(s, d).batch, hub.hub_pruned(places(s, d).edges, places(s, d).vertices)),
    "reach_chaincover": lambda s, d: covers.reach_chaincover(places(s, d).batch, places(s, d).frontier, places(s, d).chain),
    "reach_treecover": lambda s, d: covers.reach_treecover(places(s, d).batch, covers.treecover_build(places(s, d).edges, places(s, d).vertices)),
    "stream_reach": lambda s, d: streams.stream_reach(places(s, d).batch, places(s, d).index(), shared_dir(s)),
}.items():
    register(_name, _run, answers_sql(T_F))
for _name, _run in {
    "reach_hub": lambda s, d: hub.reach_hub(small(s, d).batch, small(s, d).hubs),
    "reach_pathtree": lambda s, d: covers.reach_pathtree(small(s, d).batch, small(s, d).tree),
    "reach_scan_natural": lambda s, d: answer.reach_scan(small(s, d).batch, small(s, d).index()),
    "reach_segment_natural": lambda s, d: answer.reach_segment(small(s, d).batch, small(s, d).index()),
    "reach_scan_batched": lambda s, d: answer.reach_scan(small(s, d).batch, small(s, d).index("batched")),
    "reach_scan_trivial": lambda s, d: answer.reach_scan(small(s, d).batch, once(s, (d, "trivial"), lambda: store.build(small(s, d).edges, chains.chains_trivial(small(s, d).vertices)))),
}.items():
    register(_name, _run, answers_sql(S_F))
#: The six methods of the comparison and the contour itself, on the lattice of all parts.
METHODS = {
    "scan": lambda x: answer.reach_scan(x.batch, x.index()),
    "segment": lambda x: answer.reach_segment(x.batch, x.index()),
    "contour": lambda x: answer.reach_by_contour(x.batch, x.contour, x.chain),
    "pathtree": lambda x: covers.reach_pathtree(x.batch, x.tree),
    "hub": lambda x: hub.reach_hub(x.batch, x.pruned),
    "bfs": lambda x: search.reach_bfs(x.batch, x.edges),
    "dfs": lambda x: search.reach_dfs(x.batch, x.edges),
}
for _name, _run in METHODS.items():
    register(f"reach_{_name}_lattice", lambda s, d, run=_run: run(lattice(s, d)), answers_sql(L_F))
register("reach_prefilter", lambda s, d: answer.reach_scan(lattice(s, d).batch, lattice(s, d).index(), lattice(s, d).topo), answers_sql(L_F))
for _name in ("scan", "segment"):
    register(f"reach_{_name}_documents", lambda s, d, run=METHODS[_name]: run(documents(s, d)), answers_sql(D_F))
for _d in (2, 4):
    _f = sources.rand_part(_d)
    register(f"reach_contour_rand_{_d}", lambda s, d, f=_f: (lambda x: answer.reach_by_contour(x.batch, x.contour, x.chain))(Setting(s, d, f, f.name)), answers_sql(_f))
register(
    "reach_same_chain", lambda s, d: answer.reach_scan(batches.same_chain_pairs(turns(s, d).chain), store.Index(turns(s, d).chain, turns(s, d).contour, s.createDataFrame([], "vid long, cid long, oid int, relay long, entry_oid int"), s.createDataFrame([], "vid long, cid long, oid int, relay long, exit_oid int"))).select("u", "v", "reachable"),
    f"WITH c AS ({T_F.chain_sql}) SELECT a.vid AS u, b.vid AS v, a.oid <= b.oid AS reachable FROM c a JOIN c b ON a.cid = b.cid AND abs(a.oid - b.oid) <= 3",
)
for _name, _mode, _set, _f in (("closure_seminaive", "seminaive", small, S_F), ("closure_squaring", "squaring", turns, T_F)):
    register(_name, lambda s, d, m=_mode, x=_set: _squared(x(s, d), lambda x: closure(x.edges, m), lambda x: x.closure), f"{sources.closure_cte(_f)} SELECT src, dst FROM t")
register("segments_out_shape", lambda s, d: _segments(places(s, d).index().seg_out, places(s, d).index().label_out, "entry_oid"), checks("disjoint", "labels_kept"))
register("segments_in_shape", lambda s, d: _segments(places(s, d).index().seg_in, places(s, d).index().label_in, "exit_oid"), checks("disjoint", "labels_kept"))
register("segments_merged", lambda s, d: counted(("distinct_ranges", places(s, d).index().seg_out.groupBy("cid", "lo", "hi").count().where("count > 1")), ("positive", places(s, d).index().seg_in.where("lo > hi"))), checks("distinct_ranges", "positive"))


def _segments(segments: DataFrame, labels: DataFrame, value: str) -> DataFrame:
    """Segments of a chain and relay don't overlap, and hold each label once."""
    from pyspark.sql.window import Window

    flat = segments.select("cid", "lo", "hi", F.explode("labels").alias("x")).select("cid", "lo", "hi", "x.*")
    w = Window.partitionBy("cid", "relay").orderBy("lo")
    over = flat.withColumn("prev", F.lag("hi").over(w)).where("prev >= lo")
    lost = labels.select("cid", "relay", value).join(flat, ["cid", "relay", value], "left_anti")
    return counted(("disjoint", over), ("labels_kept", lost))


def _tagged(s, d, tag):
    return lattice(s, d).vertices.where(F.col("tag") == tag)


register("reach_join_sets", lambda s, d: sets.reach_join(_tagged(s, d, "b"), _tagged(s, d, "tbs"), lattice(s, d).index()), f"{sources.closure_cte(L_F)}, v AS ({L_F.vertex_sql}) SELECT src AS u, dst AS v FROM t JOIN v a ON a.vid = src AND a.tag = 'b' JOIN v b ON b.vid = dst AND b.tag = 'tbs'")
register("descendant_path", lambda s, d: sets.descendant_path(["t", "tb", "p"], lattice(s, d).vertices, lattice(s, d).index()), f"{sources.closure_cte(L_F)}, v AS ({L_F.vertex_sql}) SELECT DISTINCT y.dst AS vid FROM t x JOIN v a ON a.vid = x.src AND a.tag = 't' JOIN v b ON b.vid = x.dst AND b.tag = 'tb' JOIN t y ON y.src = x.dst JOIN v c ON c.vid = y.dst AND c.tag = 'p'")
register("descendant_counts", lambda s, d: sets.descendant_counts(places(s, d).vertices, places(s, d).contour, places(s, d).chain), f"{sources.closure_cte(T_F)} SELECT vid, count(t.src) AS descendants FROM ({T_F.vertex_sql}) LEFT JOIN t ON t.src = vid GROUP BY vid")
register("descendants_of", lambda s, d: sets.descendants(few(s, d).vertices, few(s, d).contour, few(s, d).chain), f"{sources.closure_cte(T_F)} SELECT src AS vid, dst AS descendant FROM t")
register("ancestors_of", lambda s, d: sets.ancestors(few(s, d).vertices, few(s, d).contour, few(s, d).chain), f"{sources.closure_cte(T_F)} SELECT dst AS vid, src AS ancestor FROM t")


def _witness(s, d):
    """Every reachable pair has a witness, no other pair has one, and a witness's entry isn't after its exit."""
    x = places(s, d)
    w = answer.witness(x.batch, x.index())
    got = answer.reach_scan(x.batch, x.index())
    return counted(("some", got.where("reachable").join(w, "qid", "left_anti")), ("only", w.join(got.where("reachable"), "qid", "left_anti")), ("ordered", w.where("entry > leave")))


register("reach_witness", _witness, checks("some", "only", "ordered"))

# ---- baselines and measures
register("hub_cover", lambda s, d: counted(("answers", small(s, d).differing(hub.reach_hub(small(s, d).batch, small(s, d).hubs)))), checks("answers"))
register("pathtree_sound", lambda s, d: counted(("implied_only_reachable", covers.pathtree_unsound(small(s, d).tree, small(s, d).closure))), checks("implied_only_reachable"))
register("chain_cover_closure", lambda s, d: covers.chaincover_build(small(s, d).closure, small(s, d).chain), f"{CON_S} SELECT p_vid AS vid, q_cid AS relay, q_oid AS entry_oid FROM r")
register("size_relay_scan", lambda s, d: size.size_scan(places(s, d).index()))
register("size_relay_segment", lambda s, d: size.size_segment(places(s, d).index()))
register("size_pathtree", lambda s, d: size.size_pathtree(small(s, d).tree))
register("size_hub", lambda s, d: size.size_hub(small(s, d).hubs))
register("size_chaincover", lambda s, d: size.size_chaincover(staircase.first_reach(small(s, d).closure, small(s, d).chain), small(s, d).chain), f"{CON_S} SELECT 'size_chaincover' AS metric, CAST((SELECT count(*) FROM r) + 2 * (SELECT count(*) FROM c) AS DOUBLE) AS value")
register("contour_vs_closure", lambda s, d: size.contour_vs_closure(turns(s, d).contour, turns(s, d).frontier, turns(s, d).closure), f"{CON_T} SELECT 'contour' AS metric, CAST(count(*) AS DOUBLE) AS value FROM con UNION ALL SELECT 'frontier', CAST(count(*) AS DOUBLE) FROM r UNION ALL SELECT 'closure', CAST(count(*) AS DOUBLE) FROM t")
register("build_profile", lambda s, d: size.build_profile(places(s, d).index(), places(s, d).vertices, places(s, d).edges))
register("touched_rows", lambda s, d: answer.touched_rows(places(s, d).batch, places(s, d).index()))
register("answers_vs_closure", lambda s, d: counted(*[(n, few(s, d).differing(f(few(s, d).batch, few(s, d).index()))) for n, f in (("scan", answer.reach_scan), ("segment", answer.reach_segment))]), checks("scan", "segment"))


def _evaluated(s, d):
    """dataset, method, metric, value: index sizes of all methods on whole graphs, and each over that of scanned and of segmented labels."""
    out = None
    for x in (small(s, d), places(s, d), lattice(s, d)):
        i = x.index()
        sizes = {"relay_scan": size.size_scan(i), "relay_segment": size.size_segment(i), "pathtree": size.size_pathtree(x.tree), "hub": size.size_hub(x.pruned), "chaincover": size.size_chaincover(x.frontier, x.chain)}
        rows = cut(reduce(DataFrame.union, [df.select(F.lit(m).alias("method"), F.lit("size").alias("metric"), "value") for m, df in sizes.items()]))
        over = [rows.alias("a").join(F.broadcast(rows.where(F.col("method") == m).select(F.col("value").alias("base"))), F.col("method") != m).select("method", F.lit(f"size_over_{m}").alias("metric"), F.round(F.col("value") / F.col("base"), 6).alias("value")) for m in ("relay_scan", "relay_segment")]
        one = reduce(DataFrame.union, [rows, *over]).select(F.lit(x.f.name).alias("dataset"), "method", "metric", "value")
        out = one if out is None else out.union(one)
    return out


register("index_sizes", _evaluated)


def _sizes(s, d):
    """dataset, method, metric, value for the random graphs of the sweep, in contour cells and width, which need no cover."""
    out = None
    for n in (2, 4, 6, 8, 10, 12):
        f = sources.rand_part(n)
        x = Setting(s, d, f, f.name)
        one = counted(("contour", x.contour), ("width", x.chain.select("cid").distinct()), ("edges", x.edges)).select(F.lit(f.name).alias("dataset"), F.lit("relay").alias("method"), F.col("check").alias("metric"), F.col("violations").cast("double").alias("value"))
        out = one if out is None else out.union(one)
    return out


register("sweep_rand_part", _sizes)


def _reloaded(s, d):
    path = f"{shared_dir(s).rstrip('/')}/index-{uuid.uuid4().hex}"
    store.write(places(s, d).index(), path)
    return answer.reach_scan(places(s, d).batch, store.read(s, path))


register("index_reload", _reloaded, answers_sql(T_F))

# ---- fixtures as edge lists, and what surrounds the methods
for _f in (sources.rand_part(4), sources.rand_events(2), sources.event_lag(None), D_F, T_F, S_F, L_F, sources.commerce_layers(), sources.bench_passages()):
    register(f"edges_{_f.name}", _f.edges, f"SELECT src, dst FROM ({_f.sql})")
register("edges_embed_knn", sources.embed_knn().edges)
register("query_batch", lambda s, d: batches.query_batch(T_F.vertices(s, d), PAIRS), batches.batch_sql(T_F.vertex_sql, PAIRS))
for _name in relational.Q:
    register(_name, relational.query(_name), relational.oracle(_name))
for _name, (_run, _sql) in udfs.registered().items():
    register(_name, _run, _sql)
for _name, _run in streams.registered().items():
    register(_name, _run, streams.SQL[_name])


@alone
def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A batch of pairs of turns of all conversations, answered by scanning relay labels."""
    x = places(spark, sf_dir)
    return answer.reach_scan(x.batch, x.index())
