"""First reaches, contour and closure by columns: a task has the whole graph and some of the chains that are reached.

A vertex's first reach of a chain is the least of its successors' places there and of their first reaches, so one walk over the levels, sinks first,
gives all of a block's chains at once: edges x chains steps in all, where joins need a row for each path of two reaches. Nothing goes through the driver, and no
part of the result is kept: a frame of it is computed again where it is read twice. The graph is written once below the shared folder and read by each task, so
it isn't moved once for each block; what only counts, tests or condenses rows is done where a block's rows are made.
"""

from __future__ import annotations

import copy
import uuid
from collections.abc import Callable, Iterator
from functools import cached_property

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
from pyarrow import fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chainrelay.session import shared_dir

#: Numbers that a task holds: vertices x chains of its block.
HELD = 1 << 24
#: Of these as many have their rows made at once.
SHOWN = 1 << 21
#: Rows of a batch that a task hands on.
BATCH = 1 << 18
NONE = np.iinfo(np.int32).max


class Graph:
    """Places by chain and vertices by level, sinks first: `at` is the row of a place's vertex."""

    def __init__(self, rows: pa.Table):
        kind, a, b, oid = (rows.column(c).to_numpy() for c in ("kind", "a", "b", "oid"))
        edge = kind == 2
        order = np.lexsort((oid[~edge], b[~edge]))
        self.vid, self.cid, self.oid = (x[~edge][order] for x in (a, b, oid))
        ids = np.unique(np.concatenate((self.vid, a[edge], b[edge])))
        src, dst = np.searchsorted(ids, a[edge]), np.searchsorted(ids, b[edge])
        level = _levels(len(ids), src, dst)
        by = np.argsort(level, kind="stable")
        row = np.empty(len(ids), np.int64)
        row[by] = np.arange(len(ids))
        self.ids, self.sorted_ids, self.row = ids[by], ids, row
        self.levels = np.searchsorted(level[by], np.arange(level.max(initial=0) + 2))
        self.at = row[np.searchsorted(ids, self.vid)]
        self.chains, self.begin, self.chain = np.unique(self.cid, return_index=True, return_inverse=True)
        src, dst = row[src], row[dst]
        by = np.argsort(src, kind="stable")
        self.start, self.after = np.searchsorted(src[by], np.arange(len(ids) + 1)), dst[by]

    def rows_of(self, vid: np.ndarray) -> np.ndarray:
        """Rows of vertices, -1 for others."""
        if not len(self.ids):
            return np.full(len(vid), -1)
        at = np.minimum(np.searchsorted(self.sorted_ids, vid), len(self.ids) - 1)
        return np.where(self.sorted_ids[at] == vid, self.row[at], -1)

    def blocks(self, n: int) -> list[np.ndarray]:
        """The chains in n blocks, those with the lowest members first: nothing below a block's members reaches it."""
        low = np.full(len(self.chains), len(self.ids))
        np.minimum.at(low, self.chain, self.at)
        return np.array_split(np.argsort(low, kind="stable"), max(1, n))

    @cached_property
    def lead(self) -> np.ndarray:
        """Of places whether they are the first of their vertex."""
        lead = np.zeros(len(self.vid), bool)
        lead[np.unique(self.vid, return_index=True)[1]] = True
        return lead

    @cached_property
    def after_nth(self) -> list[np.ndarray]:
        """For vertices of few successors the first of these, the second and so on; -1: none."""
        n = np.diff(self.start)
        out = []
        for k in range(min(FEW, int(n.max(initial=0)))):
            nth = np.full(len(n), -1)
            nth[n > k] = self.after[self.start[:-1][n > k] + k]
            out.append(nth)
        return out

    @cached_property
    def most(self) -> np.ndarray:
        """The largest number of successors on each level."""
        n = np.diff(self.start)
        return np.maximum.reduceat(n, self.levels[:-1]) if len(n) else n

    def walk(self, lo: int, best: np.ndarray, step: Callable[[int, int, int], None]) -> None:
        """Fills best from row lo of the graph on, which is row 1 of best (row 0 stays as it is, for what lies lower), by the least of the successors' rows;
        step(level, from, upto) then adds what the level's vertices have of their own."""
        nth = [np.maximum(x[lo:] - lo + 1, 0) for x in self.after_nth]
        first = int(np.searchsorted(self.levels, lo, side="right")) - 1
        bounds, most = self.levels.tolist(), self.most.tolist()
        for level in range(first, len(bounds) - 1):
            a, b = max(bounds[level] - lo, 0), bounds[level + 1] - lo
            here = best[a + 1 : b + 1]
            if most[level] > FEW:
                s, e = self.start[a + lo], self.start[b + lo]
                here[:] = np.minimum.reduceat(best[np.maximum(self.after[s:e] - lo + 1, 0)], self.start[a + lo : b + lo] - s, axis=0)
            elif most[level]:
                best.take(nth[0][a:b], axis=0, out=here, mode="clip")
                for k in range(1, most[level]):
                    np.minimum(here, best.take(nth[k][a:b], axis=0, mode="clip"), out=here)
            step(level - first, a + 1, b + 1)


#: Successors up to which a vertex has its own columns of them.
FEW = 4


class Reach:
    """A block of chains of a graph with `first`: for each vertex from row lo on (row 1 there) and each of the block's chains the first place that it reaches, itself left out."""

    def __init__(self, graph: Graph, which: np.ndarray):
        self.g, which = graph, np.sort(which)
        mark = np.zeros(len(graph.chains), bool)
        mark[which] = True
        self.chains, self.mine = graph.chains[which], np.flatnonzero(mark[graph.chain])  # places on the block's chains
        self.column = np.searchsorted(which, graph.chain[self.mine])
        self.lo = int(graph.at[self.mine].min(initial=len(graph.ids)))
        self.first = np.full((len(graph.ids) - self.lo + 1, len(which)), NONE, np.int32)
        by = np.argsort(graph.at[self.mine], kind="stable")
        row, col, oid = graph.at[self.mine][by] - self.lo + 1, self.column[by], graph.oid[self.mine][by]
        beyond = np.full(len(by), NONE, np.int32)
        upto = np.searchsorted(row, graph.levels[np.searchsorted(graph.levels, self.lo, side="right") :] - self.lo + 1).tolist()
        done = 0

        def own(level: int, a: int, b: int) -> None:
            nonlocal done
            if done < upto[level]:
                some = slice(done, upto[level])
                beyond[some] = self.first[row[some], col[some]]
                np.minimum.at(self.first, (row[some], col[some]), oid[some])
                done = upto[level]

        if len(by):
            graph.walk(self.lo, self.first, own)
        self.first[row, col] = beyond  # a vertex's own place was for those before it
        up = np.flatnonzero(graph.at >= self.lo)  # the others reach nothing here; of each chain these are the first places
        self.vid, self.cid, self.oid, self.row = graph.vid[up], graph.cid[up], graph.oid[up], graph.at[up] - self.lo + 1
        new = np.append(True, self.cid[1:] != self.cid[:-1])[: len(up)]
        self.begin, self.of = np.flatnonzero(new), np.cumsum(new) - 1

    def parts(self) -> Iterator[Reach]:
        """The same, a few chains at a time."""
        some = max(1, SHOWN // max(1, len(self.first)))
        for c in range(0, len(self.chains), some):
            part, of = copy.copy(self), (self.column >= c) & (self.column < c + some)
            part.chains, part.mine, part.column, part.first = self.chains[c : c + some], self.mine[of], self.column[of] - c, self.first[:, c : c + some]
            yield part

    @cached_property
    def here(self) -> np.ndarray:
        """The first reaches of each place, those of its own chain left out."""
        here = self.first[self.row]
        own = np.searchsorted(self.chains, self.cid)
        own[own == len(self.chains)] = 0
        on = np.flatnonzero(self.chains[own] == self.cid)
        here[on, own[on]] = NONE
        return here

    def entries(self) -> pa.Table:
        """vid, relay, entry_oid: first reaches of other chains."""
        row, col = np.nonzero(self.here < NONE)
        return pa.table({"vid": self.vid[row], "relay": self.chains[col], "entry_oid": self.here[row, col]})

    @cached_property
    def kept(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(row, col, arrived) of first reaches that no later place of the same chain has too, by reached chain, then by place."""
        here = self.here
        later = np.full_like(here, NONE)
        ends = np.append(self.begin[1:], len(self.cid))[: len(self.begin)]
        longest = (ends - self.begin).max(initial=0)
        if longest > len(self.begin):
            for s, e in zip(self.begin.tolist(), ends.tolist(), strict=True):
                later[s : e - 1] = np.minimum.accumulate(here[s + 1 : e][::-1], axis=0)[::-1]
        else:
            before_end = ends[self.of] - 1 - np.arange(len(here))
            by = np.argsort(before_end, kind="stable")
            upto = np.searchsorted(before_end[by], np.arange(1, longest + 1))
            for s, e in zip(upto[:-1].tolist(), upto[1:].tolist(), strict=True):  # all chains at once, from their ends
                at = by[s:e]
                later[at] = np.minimum(later[at + 1], here[at + 1])
        col, row = np.nonzero((here < later).T)
        return row, col, here[row, col]

    def _place(self, col: np.ndarray, arrived: np.ndarray) -> np.ndarray:
        """Which of `mine` are at these places of the block's chains."""
        place = self.column.astype(np.int64) << 32 | self.g.oid[self.mine]  # sorted, as places are
        return np.searchsorted(place, col.astype(np.int64) << 32 | arrived)

    def _arrival(self, col: np.ndarray, arrived: np.ndarray) -> np.ndarray:
        """The vertices there."""
        return self.g.vid[self.mine][self._place(col, arrived)] if len(col) else self.g.vid[:0]

    def _before(self, row: np.ndarray, col: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Of kept cells whether each is the first of its two chains, and the row after which it answers."""
        head = np.ones(len(row), bool)
        head[1:] = (col[1:] != col[:-1]) | (self.cid[row[1:]] != self.cid[row[:-1]])
        return head, np.where(head, self.begin[self.of[row]], np.concatenate(([0], row[:-1] + 1))[: len(row)])

    def cells(self) -> pa.Table:
        """The contour: first reaches, and one scan along each chain from its end."""
        return self._cells(*self.kept)

    def _cells(self, row: np.ndarray, col: np.ndarray, arrived: np.ndarray) -> pa.Table:
        return pa.table({"p_vid": self.vid[row], "p_cid": self.cid[row], "p_oid": self.oid[row], "q_vid": self._arrival(col, arrived), "q_cid": self.chains[col], "q_oid": arrived})

    def heads(self) -> pa.Table:
        """For each pair of chains the cell of smallest arrival, which is that of smallest start."""
        row, col, arrived = self.kept
        head = self._before(row, col)[0]
        return self._cells(row[head], col[head], arrived[head])

    def anchors(self) -> pa.Table:
        """into (0 or 1), vid: the block's distinct starts and arrivals of cells."""
        row, col, arrived = self.kept
        start, end = np.zeros(len(self.vid), bool), np.zeros(len(self.mine), bool)
        start[row], end[self._place(col, arrived)] = True, True
        p, q = np.unique(self.vid[start]), np.unique(self.g.vid[self.mine[end]])
        return pa.table({"into": np.repeat(np.array([0, 1], np.int32), (len(p), len(q))), "vid": np.concatenate((p, q))})

    def looked_up(self) -> Iterator[pa.Table]:
        """vid, relay, entry_oid, entry_vid: for each place the contour's cell of smallest start at or after it, on each other chain."""
        row, col, arrived = self.kept
        start = self._before(row, col)[1]
        n = row - start + 1
        to = self._arrival(col, arrived)
        cuts = np.searchsorted(np.cumsum(n), np.arange(BATCH, n.sum() + BATCH, BATCH))
        for s, e in zip([0, *cuts[:-1].tolist()], cuts[:-1].tolist() + [len(n)], strict=True):
            k = n[s:e]
            place = np.repeat(start[s:e] - np.cumsum(k) + k, k) + np.arange(k.sum())
            yield pa.table({"vid": self.vid[place], "relay": np.repeat(self.chains[col[s:e]], k), "entry_oid": np.repeat(arrived[s:e], k), "entry_vid": np.repeat(to[s:e], k)})

    def segments(self) -> pa.Table:
        """into (0 or 1), cid, other_cid, lo, hi, oid: ranges of the contour's two chains that share an entry, or an exit."""
        row, col, arrived = self.kept
        head, p_oid = self._before(row, col)[0], self.oid[row]
        lo = np.where(head, 0, np.concatenate(([0], p_oid[:-1]))[: len(row)]) + 1
        size = np.zeros(len(self.chains), np.int64)
        np.maximum.at(size, self.column, self.g.oid[self.mine])
        tail = np.append(head[1:], True)[: len(row)]
        hi = np.where(tail, size[col], np.append(arrived[1:], 0)[: len(row)] - 1)
        p, q, side = self.cid[row], self.chains[col], np.zeros(len(row), np.int32)
        both = lambda x, y: np.concatenate((x, y))
        return pa.table({"into": both(side, side + 1), "cid": both(p, q), "other_cid": both(q, p), "lo": both(lo, arrived), "hi": both(p_oid, hi), "oid": both(arrived, p_oid)})

    def _reached(self) -> Iterator[tuple[int, int, np.ndarray]]:
        """place, row, mask: of the block's vertices, each once (on its first chain), which of the rows above reach it."""
        before, column = -1, None
        for place, col in zip(self.mine.tolist(), self.column.tolist(), strict=True):
            if self.g.lead[place]:
                if col != before:
                    before, column = col, self.first[1:, col].copy()
                row = int(self.g.at[place]) + 1
                yield place, row, column[row - self.lo :] <= self.g.oid[place]

    def pairs(self) -> Iterator[pa.Table]:
        """src, dst: who reaches the vertices of the block's chains."""
        src, dst, n = [], [], 0
        for place, row, who in self._reached():
            found = self.g.ids[row:][who]
            src.append(found)
            dst.append(np.full(len(found), self.g.vid[place]))
            n += len(found)
            if n >= BATCH:
                yield pa.table({"src": np.concatenate(src), "dst": np.concatenate(dst)})
                src, dst, n = [], [], 0
        if n:
            yield pa.table({"src": np.concatenate(src), "dst": np.concatenate(dst)})

    def among(self, src: np.ndarray, dst: np.ndarray) -> pa.Table:
        """Those pairs whose end is on the block's chains, and is reached."""
        own = self.mine[self.g.lead[self.mine]]
        own = own[np.argsort(self.g.vid[own])]
        if not len(own):
            return pa.table({"src": src[:0], "dst": dst[:0]})
        at = np.minimum(np.searchsorted(self.g.vid[own], dst), len(own) - 1)
        hit = np.flatnonzero(self.g.vid[own[at]] == dst)
        place = own[at[hit]]
        row = self.g.rows_of(src[hit]) - self.lo + 1
        col = np.searchsorted(self.chains, self.g.cid[place])
        hit = hit[(row > 0) & (self.first[np.maximum(row, 0), col] <= self.g.oid[place])]
        return pa.table({"src": src[hit], "dst": dst[hit]})

    def counted(self, what: Callable[[Reach], pa.Table | Iterator[pa.Table]]) -> pa.Table:
        """n: the rows that `what` has."""
        if what is Reach.pairs:
            n = sum(int(np.count_nonzero(who)) for _, _, who in self._reached())
        elif what is Reach.entries:
            n = int(np.count_nonzero(self.here < NONE))
        elif what is Reach.cells:
            n = len(self.kept[0])
        else:
            n = sum(x.num_rows for x in _tables(what(self)))
        return pa.table({"n": np.array([n], np.int64)})


def _tables(x: pa.Table | Iterator[pa.Table]) -> Iterator[pa.Table]:
    return iter((x,)) if isinstance(x, pa.Table) else x


def _levels(n: int, src: np.ndarray, dst: np.ndarray) -> np.ndarray:
    """The length of the longest path from each vertex."""
    by = np.argsort(dst, kind="stable")
    start, before = np.searchsorted(dst[by], np.arange(n + 1)).tolist(), src[by].tolist()
    left, level = np.bincount(src, minlength=n).tolist(), [0] * n
    order = [v for v in range(n) if not left[v]]
    for v in order:  # grows meanwhile
        at = level[v] + 1
        for u in before[start[v] : start[v + 1]]:
            left[u] -= 1
            if not left[u]:
                level[u] = at  # the last successor to be done is of the highest level
                order.append(u)
    if len(order) < n:
        raise ValueError("the graph has a cycle: condense it first")
    return np.array(level, np.int64)


#: Numbers that a task holds for hub labels: vertices x vertices of its block.
HUBS_HELD = 1 << 24


class Hubs:
    """Hub labels of the pairs whose end is a vertex of a block.

    Searches from hubs in turn, pruned where an earlier hub answers, leave a label of v and h just where h is the earliest of all vertices on paths between the
    two. So the earliest vertex on the paths from each vertex to the block's is enough, which is the least of its successors' and itself.
    """

    def __init__(self, graph: Graph, which: np.ndarray):
        """graph: its chains are of one vertex each."""
        self.g, n = graph, len(graph.ids)
        self.mine = np.sort(graph.at[np.isin(graph.chain, which)])
        self.lo = int(self.mine.min(initial=n))
        turn = np.empty(n, np.int32)  # by falling degree, then by id
        turn[np.lexsort((graph.ids, -np.diff(graph.start) * np.bincount(graph.after, minlength=n)))] = np.arange(n)
        self.turn = turn[self.lo :]
        self.earliest = np.full((n - self.lo + 1, len(self.mine)), NONE, np.int32)
        own = self.mine - self.lo + 1
        upto = np.searchsorted(own, graph.levels[np.searchsorted(graph.levels, self.lo, side="right") :] - self.lo + 1).tolist()
        done = 0

        def step(level: int, a: int, b: int) -> None:
            nonlocal done
            here = self.earliest[a:b]
            np.minimum(here, self.turn[a - 1 : b - 1, None], out=here, where=here < NONE)
            if done < upto[level]:
                some = np.arange(done, upto[level])
                self.earliest[own[some], some] = self.turn[own[some] - 1]
                done = upto[level]

        if len(self.mine):
            graph.walk(self.lo, self.earliest, step)

    def parts(self) -> Iterator[Hubs]:
        return iter((self,))

    def _labels(self, hubs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at, to = np.nonzero(self.earliest[1:] == hubs)
        on = at != self.mine[to] - self.lo
        return self.g.ids[self.lo :][at[on]], self.g.ids[self.mine][to[on]]

    def reached(self) -> pa.Table:
        """vid, hub: hubs that vertices reach."""
        vid, hub = self._labels(self.turn[self.mine - self.lo][None, :])
        return pa.table({"vid": vid, "hub": hub})

    def reaching(self) -> pa.Table:
        """vid, hub: hubs that reach vertices."""
        hub, vid = self._labels(self.turn[:, None])
        return pa.table({"vid": vid, "hub": hub})

    def counted(self, what: Callable[[Hubs], pa.Table]) -> pa.Table:
        """n: the labels of a side."""
        return pa.table({"n": np.array([what(self).num_rows], np.int64)})


def _written(rows: DataFrame, name: str) -> str:
    """A folder that every task can read."""
    path = f"{shared_dir(rows.sparkSession).rstrip('/')}/{name}-{uuid.uuid4().hex}"
    rows.write.parquet(path)
    return path


def _read(path: str) -> pa.Table:
    uri = path if "://" in path else path.replace("file:", "file://", 1) if path.startswith("file:/") else f"file://{path}"
    store, at = fs.FileSystem.from_uri(uri)
    return pq.read_table(at, filesystem=store)


class Columns:
    """What a frame by columns is made from, for operators that need less of it than its rows."""

    def __init__(self, edges: DataFrame, chain: DataFrame, what: Callable, shape: str, kind: type = Reach, held: int | None = None):
        links = edges.select("src", "dst").distinct().select(F.col("src").cast("long").alias("a"), F.col("dst").cast("long").alias("b"), F.lit(0).alias("oid"), F.lit(2).alias("kind"))
        places = chain.select(F.col("vid").cast("long").alias("a"), F.col("cid").cast("long").alias("b"), F.col("oid").cast("int").alias("oid"), F.lit(1).alias("kind"))
        self.spark, self.what, self.shape, self.kind = edges.sparkSession, what, shape, kind
        self.path = _written(places.unionByName(links), "graph")
        sizes = self.spark.read.parquet(self.path).where("kind = 1").agg(F.count("*").alias("n"), F.countDistinct("b").alias("chains")).first()
        cores = self.spark.sparkContext.defaultParallelism
        self.blocks = max(1, -(-sizes["n"] * sizes["chains"] // (held or HELD)), min(sizes["chains"], 2 * cores))
        self.tasks = min(self.blocks, 4 * cores)

    def frame(self, make: Callable[..., Iterator[pa.Table]], shape: str) -> DataFrame:
        """The rows that `make` has of each block. A task reads the graph and walks it once for each of its blocks."""
        path, blocks, tasks, kind = self.path, self.blocks, self.tasks, self.kind
        schema = pa.schema([(name, pa.int64() if kind == "long" else pa.int32()) for name, kind in (c.split() for c in shape.split(", "))])

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for task in (x for b in batches for x in b.column(0).to_pylist()):
                graph = Graph(_read(path))
                for which in graph.blocks(blocks)[task::tasks]:
                    for found in make(kind(graph, which)):
                        yield from found.cast(schema).to_batches(max_chunksize=BATCH)

        return self.spark.range(0, tasks, 1, tasks).mapInArrow(run, shape)

    def of_parts(self, what: Callable, shape: str) -> DataFrame:
        return self.frame(lambda block: (x for part in block.parts() for x in _tables(what(part))), shape)

    def rows(self) -> DataFrame:
        df = self.of_parts(self.what, self.shape)
        df._columns = self
        return df

    def counted(self) -> DataFrame:
        """n of each part: its rows, which aren't handed on."""
        what = self.what
        return self.of_parts(lambda part: part.counted(what), "n long")

    def among(self, pairs: DataFrame) -> DataFrame:
        """Those of the pairs (src, dst) that are connected: each is tested by the task that has its end's chain."""
        asked = _written(pairs.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst")).distinct(), "asked")

        def tested(block: Reach) -> Iterator[pa.Table]:
            rows = _read(asked)
            yield block.among(rows.column("src").to_numpy(), rows.column("dst").to_numpy())

        return self.frame(tested, "src long, dst long")


def columns_of(df: DataFrame, *what: Callable) -> Columns | None:
    """How a frame is made by columns, if it is, and of these rows."""
    found = df.__dict__.get("_columns")
    return found if found is not None and found.what in what else None


def counted(df: DataFrame) -> DataFrame:
    """n: the rows of a frame; where it is made by columns they are counted there."""
    found = df.__dict__.get("_columns")
    return df.agg(F.count("*").alias("n")) if found is None else found.counted().agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"))


def hub_columns(edges: DataFrame, vertices: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The labels of hub_pruned of an acyclic graph: (vid, hub) for reaching and (vid, hub) for being reached. Each frame is made anew where it is read."""
    links = edges.where("src <> dst")
    every = vertices.select("vid").union(links.select("src")).union(links.select("dst")).distinct().select("vid", F.col("vid").alias("cid"), F.lit(1).alias("oid"))
    out = Columns(links, every, Hubs.reached, "vid long, hub long", Hubs, HUBS_HELD)
    into = copy.copy(out)
    into.what = Hubs.reaching
    return out.rows(), into.rows()


def first_reach_columns(edges: DataFrame, chain: DataFrame) -> DataFrame:
    """vid, relay, entry_oid: the first position of each other chain that a vertex reaches."""
    return Columns(edges, chain, Reach.entries, "vid long, relay long, entry_oid int").rows()


def contour_columns(edges: DataFrame, chain: DataFrame) -> DataFrame:
    """The contour, as contour_squaring has it."""
    return Columns(edges, chain, Reach.cells, "p_vid long, p_cid long, p_oid int, q_vid long, q_cid long, q_oid int").rows()


def lookup_columns(edges: DataFrame, chain: DataFrame) -> DataFrame:
    """vid, relay, entry_oid, entry_vid: contour_lookup of all places in contour_columns. A task has all cells to its chains, so places and cells needn't meet by a join."""
    return Columns(edges, chain, Reach.looked_up, "vid long, relay long, entry_oid int, entry_vid long").rows()


def segments_columns(edges: DataFrame, chain: DataFrame) -> DataFrame:
    """The ranges of contour_columns, as contour_segments has them."""
    found = Columns(edges, chain, Reach.segments, "into int, cid long, other_cid long, lo int, hi int, oid int").rows()
    return found.select(F.when(F.col("into") == 1, "in").otherwise("out").alias("side"), "cid", "other_cid", "lo", "hi", "oid")


def closure_columns(edges: DataFrame, chain: DataFrame) -> DataFrame:
    """All (src, dst) with a path. chain has every vertex."""
    return Columns(edges, chain, Reach.pairs, "src long, dst long").rows()
