"""Road networks: distances, cells, landmarks, bounds, and fuzzy range queries along roads.

``nodes`` have an id; ``edges`` have (n1, n2, len, edge_no) with n1 < n2 and whole-number lengths. A
location is an edge and an offset from its smaller node. Points are (pid, n1, n2, len, off, txt).
"""

from __future__ import annotations

import heapq
import math
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from fuzzyplace.functions import text
from fuzzyplace.operators import selectivity
from fuzzyplace.operators.filter_index import FilterIndex, build_filter_index, filter_candidates, matching_strings
from fuzzyplace.operators.packing import global_rank
from fuzzyplace.operators.planar import PlanRun
from fuzzyplace.sources.storage import small, stored

#: Shares of sources that search a cell apart, and rounds of a search whose new rows are kept apart.
CELL_SHARES, LOG_ROUNDS = 8, 8
#: Unsure targets that one search pursues.
PURSUED = 2_048
#: Most edges that are sent whole to every task (24 bytes each, twice); beyond, distances go by joins.
BROADCAST_EDGES = 2_000_000


@dataclass
class Network:
    """Nodes, edges in normal form, and the symmetric adjacency (node, nbr, len)."""

    nodes: DataFrame
    edges: DataFrame
    adj: DataFrame
    n_edges: int
    _shipped: Broadcast | None = None

    @classmethod
    def from_tables(cls, nodes: DataFrame, edges: DataFrame) -> Network:
        normal = stored(edges.select(F.least("n1", "n2").alias("n1"), F.greatest("n1", "n2").alias("n2"), "len", "edge_no"), "edges")
        both = normal.select(F.col("n1").alias("node"), F.col("n2").alias("nbr"), "len").unionByName(normal.select(F.col("n2").alias("node"), F.col("n1").alias("nbr"), "len"))
        return cls(nodes.select("id"), normal, both, normal.count())

    @property
    def fits(self) -> bool:
        """Whether the whole adjacency may be sent to every task."""
        return self.n_edges <= BROADCAST_EDGES

    def shipped(self) -> Broadcast:
        """The adjacency in every task; only for networks below the stated size."""
        if not self.fits:
            raise ValueError(f"{self.n_edges} edges: beyond {BROADCAST_EDGES} distances go by the engines 'frontier' and 'cells'")
        if self._shipped is None:
            table = self.edges.select("n1", "n2", "len").toArrow()
            self._shipped = self.edges.sparkSession.sparkContext.broadcast(Graph.of(*(np.asarray(table.column(c), dtype=np.int64) for c in ("n1", "n2", "len"))))
        return self._shipped


@dataclass
class Graph:
    """An adjacency as sorted arrays: nodes by place, the neighbours of place i at ``offsets[i]:offsets[i + 1]``."""

    ids: np.ndarray
    offsets: np.ndarray
    nbrs: np.ndarray
    lens: np.ndarray

    @classmethod
    def of(cls, a: np.ndarray, b: np.ndarray, w: np.ndarray) -> Graph:
        src, dst, lens = np.r_[a, b], np.r_[b, a], np.r_[w, w]
        ids, places = np.unique(src, return_inverse=True)
        order = np.argsort(places, kind="stable")
        return cls(ids, np.searchsorted(places[order], np.arange(len(ids) + 1)), np.searchsorted(ids, dst[order]), lens[order])

    def place(self, node: int) -> int:
        i = int(np.searchsorted(self.ids, node))
        return i if i < len(self.ids) and self.ids[i] == node else -1

    def around(self, i: int) -> Iterator[tuple[int, int]]:
        a, b = self.offsets[i], self.offsets[i + 1]
        return zip(self.nbrs[a:b].tolist(), self.lens[a:b].tolist(), strict=True)

    def expand(self, starts: list[tuple[int, int]], radius: int | None) -> dict[int, int]:
        """Least distances of places from the starts (node, distance), up to the radius, by a heap."""
        best: dict[int, int] = {}
        heap = [(d, i) for n, d in starts if (i := self.place(n)) >= 0 and (radius is None or d <= radius)]
        heapq.heapify(heap)
        while heap:
            d, i = heapq.heappop(heap)
            if i in best:
                continue
            best[i] = d
            for m, step in self.around(i):
                if m not in best and (radius is None or d + step <= radius):
                    heapq.heappush(heap, (d + step, m))
        return best

    def pursue(self, starts: list[tuple[int, int]], radius: int, marks: np.ndarray, targets: list[tuple[int, int, int, int]], spans: list[tuple[int, int] | None], direct: list[int | None]) -> tuple[list[int | None], int]:
        """The distance of each target (n1, n2, len, off) within the radius, and how many nodes were expanded.

        Nodes are taken by their distance plus a lower bound of the way on to any target; ``spans`` has the least and
        greatest distance of the targets from each landmark, ``marks`` the nodes' own (-1: unreachable). The search
        ends when no open node can lie on a nearer way to a target. ``direct`` holds ways along the start's own edge.
        """
        best = [d if d is not None and d <= radius else None for d in direct]
        by_node: dict[int, list[tuple[int, int]]] = {}
        for t, (n1, n2, length, off) in enumerate(targets):
            for node, more in ((n1, off), (n2, length - off)):
                by_node.setdefault(self.place(node), []).append((t, more))
        held = [(k, *span) for k, span in enumerate(spans) if span]
        known: dict[int, int] = {}

        def lower(i: int) -> int:
            if i not in known:
                row = marks[i]
                known[i] = max([0, *(max(low - int(row[k]), int(row[k]) - high) for k, low, high in held if row[k] >= 0)])
            return known[i]

        met = [(d, t) for t, d in enumerate(best) if d is not None]
        heapq.heapify(met)
        done: set[int] = set()
        pending, settled = len(targets), set()
        heap = [(d + lower(i), d, i) for n, d in starts if (i := self.place(n)) >= 0 and d + lower(i) <= radius]
        heapq.heapify(heap)
        while heap:
            bound, d, i = heapq.heappop(heap)
            if i in settled:
                continue
            while met and met[0][0] <= bound:  # no way through an open node is shorter
                _, t = heapq.heappop(met)
                pending -= t not in done
                done.add(t)
            if not pending:
                break
            settled.add(i)
            for t, more in by_node.get(i, ()):
                if d + more <= radius and (best[t] is None or d + more < best[t]):
                    best[t] = d + more
                    heapq.heappush(met, (d + more, t))
            for m, step in self.around(i):
                if m not in settled and (far := d + step + lower(m)) <= radius:
                    heapq.heappush(heap, (far, d + step, m))
        return best, len(settled)


def _ends(sources: DataFrame, key: str = "qid") -> DataFrame:
    """Both ends of each source's edge with the distance to them."""
    a = sources.select(key, F.col("n1").alias("node"), F.col("off").alias("dist"))
    b = sources.select(key, F.col("n2").alias("node"), (F.col("len") - F.col("off")).alias("dist"))
    return a.unionByName(b)


def distances_within(net: Network, sources: DataFrame, radius: str | None = "radius", engine: str = "auto", key: str = "qid", cells: DataFrame | None = None) -> DataFrame:
    """(key, node, dist): least distances from each source to the nodes within its radius.

    ``broadcast`` runs one heap search per source over the whole adjacency in a task; ``frontier``
    relaxes by joins, round after round, and needs no copy of the network; ``cells`` searches cell by cell of a
    partition (n1, n2, cell), so a round crosses whole cells, and a task holds one cell; ``auto`` decides by
    the checked number of edges and by whether cells are given. ``radius`` names a column of the sources; None is unbounded.
    """
    if engine == "auto":
        engine = "broadcast" if net.fits else "frontier" if cells is None else "cells"
    limit = F.col(radius).cast("long") if radius else F.lit(None).cast("long")
    if engine == "broadcast":
        shipped = net.shipped()
        schema = pa.schema([(key, pa.int64()), ("node", pa.int64()), ("dist", pa.int64())])

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            graph = shipped.value
            for batch in batches:
                for r in batch.to_pylist():
                    got = graph.expand([(r["n1"], r["off"]), (r["n2"], r["len"] - r["off"])], r["limit"])
                    at = np.fromiter(got.keys(), np.int64, len(got))
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(got), r["key"])), pa.array(graph.ids[at]), pa.array(np.fromiter(got.values(), np.int64, len(got)))], schema=schema)

        rows = sources.select(F.col(key).cast("long").alias("key"), "n1", "n2", "len", "off", limit.alias("limit"))
        # One source is one search: spread them, whatever files they came from.
        return rows.repartition(sources.sparkSession.sparkContext.defaultParallelism, "key").mapInArrow(run, f"{key} long, node long, dist long")
    limits = stored(sources.select(F.col(key).cast("long").alias(key), limit.alias("limit")), "limits")
    starts = _ends(sources, key).withColumn(key, F.col(key).cast("long")).join(small(limits), key).where(F.col("limit").isNull() | (F.col("dist") <= F.col("limit")))
    fresh = stored(starts.groupBy(key, "node", "limit").agg(F.min("dist").alias("dist")), "reach")
    if engine == "cells":
        if cells is None:
            raise ValueError("the engine 'cells' needs a cell partition (n1, n2, cell)")
        step = _through_cells(net, cells, key)
    else:

        def step(front: DataFrame) -> DataFrame:
            return front.join(net.adj, "node").select(key, F.col("nbr").alias("node"), "limit", (F.col("dist") + F.col("len")).alias("dist")).where("limit is null or dist <= limit")

    # Each round writes what it found nearer than before; only now and then is the whole table written again.
    log = [fresh]
    while not fresh.isEmpty():
        found = step(fresh).groupBy(key, "node", "limit").agg(F.min("dist").alias("dist"))
        known = _nearest(log, key).select(key, "node", F.col("dist").alias("had"))
        fresh = stored(found.join(known, [key, "node"], "left").where("had is null or dist < had").drop("had"), "reach")
        log = [*log, fresh] if len(log) < LOG_ROUNDS else [stored(_nearest([*log, fresh], key), "reach")]
    return _nearest(log, key).select(key, "node", "dist")


def _nearest(log: list[DataFrame], key: str) -> DataFrame:
    """The least distance of each (key, node) in the tables of several rounds."""
    every = log[0]
    for other in log[1:]:
        every = every.unionByName(other)
    return every.groupBy(key, "node", "limit").agg(F.min("dist").alias("dist"))


def _through_cells(net: Network, cells: DataFrame, key: str):
    """A round of the search by cells: from new distances of nodes to all that they reach inside their cells.

    Sources meet a cell in one task per share of them; a share holds the cell's edges once.
    """
    edges = stored(net.edges.join(cells, ["n1", "n2"]).select("cell", "n1", "n2", "len"), "cell_edges")
    dealt = stored(edges.withColumn("share", F.explode(F.sequence(F.lit(0), F.lit(CELL_SHARES - 1)))), "cell_shares")
    ends = edges.select("cell", F.col("n1").alias("node")).unionByName(edges.select("cell", F.col("n2").alias("node"))).distinct()
    ends = stored(ends, "cell_nodes")
    schema = pa.schema([(key, pa.int64()), ("node", pa.int64()), ("limit", pa.int64()), ("dist", pa.int64())])

    def search(asked: pa.Table, inside: pa.Table) -> pa.Table:
        columns: list[list] = [[], [], [], []]
        if asked.num_rows and inside.num_rows:
            graph = Graph.of(*(inside.column(c).to_numpy() for c in ("n1", "n2", "len")))
            starts: dict[tuple, list] = {}
            for k, node, limit, dist in zip(*(asked.column(c).to_pylist() for c in (key, "node", "limit", "dist")), strict=True):
                starts.setdefault((k, limit), []).append((node, dist))
            for (k, limit), some in starts.items():
                for at, dist in graph.expand(some, limit).items():
                    for column, value in zip(columns, (k, int(graph.ids[at]), limit, dist), strict=True):
                        column.append(value)
        return pa.table([pa.array(c, pa.int64()) for c in columns], schema=schema)

    def step(front: DataFrame) -> DataFrame:
        asked = front.join(ends, "node").withColumn("share", F.pmod(F.xxhash64(key), F.lit(CELL_SHARES)).cast("int"))
        return asked.groupBy("cell", "share").cogroup(dealt.groupBy("cell", "share")).applyInArrow(search, f"{key} long, node long, limit long, dist long")

    return step


def object_distance(q: dict[str, Column], p: dict[str, Column], d1: Column, d2: Column) -> Column:
    """Distance of a location and an object from the distances to the object's edge's ends.

    On one edge the direct gap counts too; NULL if nothing connects them.
    """
    same = (q["n1"] == p["n1"]) & (q["n2"] == p["n2"])
    return F.least(F.when(same, F.abs(q["off"] - p["off"])), d1 + p["off"], d2 + p["len"] - p["off"])


def _with_distance(rows: DataFrame, reach: DataFrame) -> DataFrame:
    """Add ``dist`` to (qid, n1, n2, len, off, q_n1, q_n2, q_off, ...) from reached nodes."""
    one = reach.select("qid", F.col("node").alias("n1"), F.col("dist").alias("d1"))
    two = reach.select("qid", F.col("node").alias("n2"), F.col("dist").alias("d2"))
    met = rows.join(one, ["qid", "n1"], "left").join(two, ["qid", "n2"], "left")
    q = {c: F.col(f"q_{c}") for c in ("n1", "n2", "off")}
    return met.withColumn("dist", object_distance(q, {c: F.col(c) for c in ("n1", "n2", "len", "off")}, F.col("d1"), F.col("d2"))).drop("d1", "d2")


def _asked(queries: DataFrame) -> DataFrame:
    keep = [c for c in ("pattern", "tau", "radius") if c in queries.columns]
    return queries.select(F.col("qid").cast("long").alias("qid"), F.col("n1").alias("q_n1"), F.col("n2").alias("q_n2"), F.col("off").alias("q_off"), *keep)


def road_range(net: Network, points: DataFrame, queries: DataFrame, engine: str = "auto") -> DataFrame:
    """(qid, pid, txt, dist): the points within each query's radius, no text."""
    reach = stored(distances_within(net, queries, engine=engine), "reach")
    asked = _asked(queries)
    touched = reach.join(net.adj, "node").select("qid", F.least("node", "nbr").alias("n1"), F.greatest("node", "nbr").alias("n2"))
    own = asked.select("qid", F.col("q_n1").alias("n1"), F.col("q_n2").alias("n2"))
    rows = points.join(touched.unionByName(own).distinct(), ["n1", "n2"]).join(asked, "qid")
    return _with_distance(rows, reach).where(F.col("dist") <= F.col("radius"))


def road_spatial_first(net: Network, points: DataFrame, queries: DataFrame, engine: str = "auto", verify: str = "inline") -> PlanRun:
    """Baseline: expand the network to the radius, then test the text of all points met.

    The test runs as points are met (``inline``), or on the stored answer of the range (``post``).
    """
    rows = road_range(net, points, queries, engine)
    if verify == "post":
        rows = stored(rows, "in_range")
    return PlanRun(_near(rows).select("qid", "pid", "txt", "edits", "dist"), {"in_range": rows, "edit_calls": rows})


def _near(rows: DataFrame) -> DataFrame:
    """The rows whose string is within tau edits of the pattern, with the edits."""
    some = rows.where(F.abs(F.length("txt") - F.length("pattern")) <= F.col("tau"))
    return some.withColumn("edits", text.banded_edits(F.col("txt"), F.col("pattern"), F.col("tau"))).where("edits >= 0")


def road_exact(net: Network, points: DataFrame, queries: DataFrame) -> DataFrame:
    """Ground truth (qid, pid, txt, edits, dist): rounds of joins up to the radius, then every point's distance and whole edit distance."""
    reach = stored(distances_within(net, queries, engine="frontier"), "reach")
    one = reach.select("qid", F.col("node").alias("n1"), F.col("dist").alias("d1"))
    two = reach.select("qid", F.col("node").alias("n2"), F.col("dist").alias("d2"))
    asked = _asked(queries)
    # A point in range lies on an edge with a reached end, or on the query's own edge.
    met = points.join(one, "n1").select("qid", "pid").unionByName(points.join(two, "n2").select("qid", "pid"))
    met = met.unionByName(points.join(asked, (F.col("n1") == F.col("q_n1")) & (F.col("n2") == F.col("q_n2"))).select("qid", "pid")).distinct()
    rows = points.join(met, "pid").join(asked, "qid")
    far = _with_distance(rows, reach).withColumn("edits", text.edit_distance(F.col("txt"), F.col("pattern")))
    return far.where("dist <= radius and edits <= tau").select("qid", "pid", "txt", "edits", "dist")


def attach_points(net: Network, points: DataFrame, key: str = "oid") -> DataFrame:
    """Points (oid, n1, n2, off, txt), with ends in any order, as (pid, n1, n2, len, off, txt, oid) along the edges.

    Ends are put in the network's order and offsets counted from the smaller one; points whose edge does not exist or is
    shorter than their offset go. Ids are ranks by edge and offset, so points of an edge are neighbours.
    """
    turned = F.col("n1") > F.col("n2")
    placed = points.withColumns({"a": F.least("n1", "n2"), "b": F.greatest("n1", "n2"), "turned": turned}).drop("n1", "n2").withColumnsRenamed({"a": "n1", "b": "n2"})
    met = placed.join(net.edges.select("n1", "n2", "len"), ["n1", "n2"]).withColumn("off", F.when(F.col("turned"), F.col("len") - F.col("off")).otherwise(F.col("off"))).where("off between 0 and len")
    ranked, _ = global_rank(met.drop("turned"), ["n1", "n2", "off", key], "pid")
    return ranked.select("pid", "n1", "n2", "len", "off", "txt", *([key] if key in ranked.columns else []))


def point_groups(points: DataFrame) -> DataFrame:
    """(n1, n2, len, members): the points of each edge in order, as one group; an edge's points are few."""
    return points.groupBy("n1", "n2", "len").agg(F.sort_array(F.collect_list(F.struct("off", "pid", "txt"))).alias("members"))


def road_string_first(index: FilterIndex, net: Network, points: DataFrame, queries: DataFrame, engine: str = "auto") -> PlanRun:
    """Baseline: the strings near each pattern, then the exact distance of their points."""
    strings = matching_strings(index, queries).select("qid", "txt", "edits").distinct().withColumn("qid", F.col("qid").cast("long"))
    rows = strings.join(points, "txt").join(_asked(queries), "qid")
    far = _with_distance(rows, distances_within(net, queries, engine=engine))
    return PlanRun(far.where(F.col("dist") <= F.col("radius")).select("qid", "pid", "txt", "edits", "dist"), {"strings": strings, "points": rows})


def road_nearest(net: Network, points: DataFrame, places: DataFrame, widths: tuple[int, ...] = (500, 4000)) -> DataFrame:
    """(qid, pid, txt, dist): the nearest point along the roads of each place, ties to the smaller id."""
    left, found = places, None
    for radius in (*widths, None):
        wide = left.withColumn("radius", F.lit(radius if radius is not None else 2**53).cast("long"))
        best = road_range(net, points, wide).groupBy("qid").agg(F.min_by(F.struct("pid", "txt", "dist"), F.struct("dist", "pid")).alias("b")).select("qid", "b.*")
        best = stored(best, "nearest")
        found = best if found is None else found.unionByName(best)
        left = left.join(best.select("qid"), "qid", "left_anti")
        if left.isEmpty():
            break
    return found


def pick_seeds(points: DataFrame, m: int) -> DataFrame:
    """m points at random but repeatably: those with the smallest hashes of their ids."""
    return points.orderBy(F.xxhash64("pid"), "pid").limit(m).select(F.col("pid").alias("seed"), "n1", "n2", "len", "off")


def nearest_seed(net: Network, seeds: DataFrame, engine: str = "auto") -> DataFrame:
    """(node, best struct<dist, seed>): one multi-source search carries the least (distance, seed) to every node.

    Below the stated network size it runs over the whole adjacency in a task; beyond, by rounds of joins.
    """
    if engine == "auto":
        engine = "broadcast" if net.fits else "frontier"
    starts = _ends(seeds, "seed").groupBy("node").agg(F.min(F.struct("dist", "seed")).alias("best"))
    if engine == "broadcast":
        shipped = net.shipped()
        schema = pa.schema([("node", pa.int64()), ("dist", pa.int64()), ("seed", pa.int64())])

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            graph = shipped.value
            heap = [(r["dist"], r["seed"], i) for batch in batches for r in batch.to_pylist() if (i := graph.place(r["node"])) >= 0]
            heapq.heapify(heap)
            best: dict[int, tuple[int, int]] = {}
            while heap:
                d, seed, i = heapq.heappop(heap)
                if i in best:
                    continue
                best[i] = (d, seed)
                for m, more in graph.around(i):
                    if m not in best:
                        heapq.heappush(heap, (d + more, seed, m))
            yield pa.RecordBatch.from_arrays([pa.array(graph.ids[list(best)], pa.int64()), pa.array([b[0] for b in best.values()], pa.int64()), pa.array([b[1] for b in best.values()], pa.int64())], schema=schema)

        # All seeds (m of them) start one search, so they meet in one task.
        found = starts.select("node", "best.dist", "best.seed").coalesce(1).mapInArrow(run, "node long, dist long, seed long")
        return found.select("node", F.struct("dist", "seed").alias("best"))
    fresh = stored(starts, "cells")
    known = fresh
    while not fresh.isEmpty():
        front = fresh.join(net.adj, "node").select(F.col("nbr").alias("node"), F.struct((F.col("best.dist") + F.col("len")).alias("dist"), F.col("best.seed").alias("seed")).alias("best")).groupBy("node").agg(F.min("best").alias("best"))
        fresh = stored(front.join(known.withColumnRenamed("best", "had"), "node", "left").where("had is null or best < had").drop("had"), "cells")
        known = stored(known.unionByName(fresh).groupBy("node").agg(F.min("best").alias("best")), "cells")
    return known


def partition_cells(net: Network, points: DataFrame, m: int = 100, seeds: DataFrame | None = None, engine: str = "auto") -> DataFrame:
    """(n1, n2, cell): each edge with the seed nearest to one of its ends, ties to the smaller seed."""
    near = stored(nearest_seed(net, pick_seeds(points, m) if seeds is None else seeds, engine), "near_seed")
    ends = net.edges.join(near.select(F.col("node").alias("n1"), F.col("best").alias("b1")), "n1", "left").join(near.select(F.col("node").alias("n2"), F.col("best").alias("b2")), "n2", "left")
    # Edges that no seed reaches form the cell -1.
    return ends.select("n1", "n2", F.coalesce(F.least("b1", "b2")["seed"], F.lit(-1)).alias("cell"))


def pick_landmarks(net: Network, count: int = 4, strategy: str = "farthest", places: DataFrame | None = None) -> list[int]:
    """Landmark nodes: ``random`` by hash, ``farthest`` from those chosen so far (first from the least node), or one in each sector
    around the middle of the nodes' places (id, x, y): ``planar`` the farthest, ``planar_opt`` exchanged while bounds improve.
    """
    if strategy in ("planar", "planar_opt"):
        if places is None:
            raise ValueError(f"the landmark strategy {strategy!r} needs the nodes' places (id, x, y)")
        return planar_landmarks(net, places, count, optimise=strategy == "planar_opt")
    if strategy == "random":
        return [r["id"] for r in net.nodes.orderBy(F.xxhash64("id"), "id").limit(count).collect()]
    if strategy != "farthest":
        raise ValueError(f"no landmark strategy {strategy!r}: random, farthest, planar or planar_opt")
    chosen: list[int] = []
    first = net.nodes.agg(F.min("id")).first()[0]
    for k in range(count):
        far = landmark_distances(net, chosen or [first])
        least = F.array_min("rdist")
        row = far.where(~F.col("id").isin(chosen)).select("id", least.alias("d")).where("d is not null").orderBy(F.desc("d"), "id").first() if chosen else far.select("id", F.col("rdist")[0].alias("d")).where("d is not null").orderBy(F.desc("d"), "id").first()
        if row is None:
            break
        chosen.append(row["id"])
    return chosen


def planar_landmarks(net: Network, places: DataFrame, count: int = 4, optimise: bool = False, tries: int = 4, sample: int = 64) -> list[int]:
    """One landmark per sector around the middle of the places (id, x, y): the node farthest by road.

    With ``optimise`` each sector's landmark may give way to one of its next ``tries`` farthest nodes if that
    raises the mean lower bound over pairs of a hash sample of nodes.
    """
    middle = places.agg(F.avg("x").alias("mx"), F.avg("y").alias("my")).first()
    dx, dy = F.col("x") - middle["mx"], F.col("y") - middle["my"]
    start = places.orderBy(dx * dx + dy * dy, "id").first()["id"]
    sector = F.least(F.floor((F.atan2(dy, dx) + math.pi) * count / (2 * math.pi)), F.lit(count - 1))
    far = landmark_distances(net, [start]).select("id", F.col("rdist")[0].alias("d")).where("d is not null")
    ranked = places.select("id", sector.alias("sector")).join(far, "id").withColumn("rank", F.row_number().over(Window.partitionBy("sector").orderBy(F.desc("d"), "id")))
    # At most count * (tries + 1) rows come to the driver.
    rows = ranked.where(F.col("rank") <= (1 + tries if optimise else 1)).orderBy("sector", "rank").collect()
    groups = [[r["id"] for r in rows if r["sector"] == k] for k in range(count)]
    groups = [g for g in groups if g]
    chosen = [g[0] for g in groups]
    if not optimise:
        return chosen
    every = [i for g in groups for i in g]
    held = landmark_distances(net, every).orderBy(F.xxhash64("id"), "id").limit(sample).collect()
    table = {m: np.array([np.nan if r["rdist"][k] is None else r["rdist"][k] for r in held], float) for k, m in enumerate(every)}

    def mean_bound(marks: list[int]) -> float:
        gaps = np.stack([np.abs(table[m][:, None] - table[m][None, :]) for m in marks])
        return float(np.nanmean(np.nanmax(np.nan_to_num(gaps), axis=0)))

    for k, g in enumerate(groups):
        chosen = max(([*chosen[:k], other, *chosen[k + 1 :]] for other in g), key=mean_bound)
    return chosen


def landmark_distances(net: Network, marks: list[int], engine: str = "auto") -> DataFrame:
    """(id, rdist): for every node its distances to the landmarks, in their order; NULL where unreachable."""
    spark = net.edges.sparkSession
    sources = spark.createDataFrame([(i, m, m, 0, 0) for i, m in enumerate(marks)], "qid long, n1 long, n2 long, len long, off long")
    far = distances_within(net, sources, radius=None, engine=engine)
    wide = far.groupBy("node").agg(F.map_from_entries(F.collect_list(F.struct("qid", "dist"))).alias("by"))
    rdist = F.array(*[F.try_element_at("by", F.lit(i).cast("long")) for i in range(len(marks))])
    return net.nodes.join(wide.select(F.col("node").alias("id"), rdist.alias("rdist")), "id", "left").select("id", F.coalesce("rdist", F.array(*[F.lit(None).cast("long") for _ in marks])).alias("rdist"))


def place_landmarks(places: DataFrame, rdist: DataFrame, name: str = "lm") -> DataFrame:
    """Add the landmark distances of locations (n1, n2, len, off), from those of their edge's ends."""
    a = rdist.select(F.col("id").alias("n1"), F.col("rdist").alias("_r1"))
    b = rdist.select(F.col("id").alias("n2"), F.col("rdist").alias("_r2"))
    out = places.join(a, "n1").join(b, "n2")
    return out.withColumn(name, F.zip_with("_r1", "_r2", lambda x, y: F.least(F.col("off") + x, F.col("len") - F.col("off") + y))).drop("_r1", "_r2")


def distance_bounds(lp: Column, lq: Column) -> tuple[Column, Column]:
    """Lower and upper bound of a distance from both sides' landmark distances.

    A landmark that reaches one side only proves that no path exists: the lower bound is then
    the largest long.
    """
    gaps = F.zip_with(lp, lq, lambda x, y: F.when(x.isNull() != y.isNull(), F.lit(2**62)).otherwise(F.abs(x - y)))
    sums = F.zip_with(lp, lq, lambda x, y: x + y)
    return F.coalesce(F.array_max(gaps), F.lit(0)), F.array_min(sums)


@dataclass
class RoadIndex:
    """Everything the five-stage plan looks up, built once per network and point set."""

    net: Network
    cells: DataFrame
    points: DataFrame  # with cell and lm
    index: FilterIndex
    rdist: DataFrame
    hulls: DataFrame  # (cell, lo, hi)
    marks: list[int] = field(default_factory=list)


def build_road_index(net: Network, points: DataFrame, m: int = 100, landmarks: int = 4, strategy: str = "farthest", q: int = 2, places: DataFrame | None = None, seeds: DataFrame | None = None) -> RoadIndex:
    """Cells, landmark distances and the string filter index; ``places`` (id, x, y) are for the planar strategies."""
    cells = stored(partition_cells(net, points, m, seeds), "cells")
    marks = pick_landmarks(net, landmarks, strategy, places)
    rdist = stored(landmark_distances(net, marks), "landmarks")
    placed = stored(place_landmarks(points.join(cells, ["n1", "n2"]), rdist).repartition("cell"), "points")
    return RoadIndex(net, cells, placed, build_filter_index(placed, "cell", q), rdist, stored(_hulls(net, cells, rdist, len(marks)), "hulls"), marks)


def _hulls(net: Network, cells: DataFrame, rdist: DataFrame, count: int) -> DataFrame:
    """(cell, lo, hi): the least and greatest landmark distances of any place in a cell; NULL for a landmark that some place does not reach."""
    one, two = rdist.select(F.col("id").alias("n1"), F.col("rdist").alias("r1")), rdist.select(F.col("id").alias("n2"), F.col("rdist").alias("r2"))
    ends = net.edges.join(cells, ["n1", "n2"]).join(one, "n1").join(two, "n2")
    whole = lambda k, value: F.when(F.count(F.lit(1)) == F.count(F.col("r1")[k] + F.col("r2")[k]), value)
    # The farthest place of an edge lies between its ends, where both ways are as long.
    low = F.array(*[whole(k, F.min(F.least(F.col("r1")[k], F.col("r2")[k]))) for k in range(count)])
    high = F.array(*[whole(k, F.max(F.ceil((F.col("r1")[k] + F.col("r2")[k] + F.col("len")) / 2))) for k in range(count)])
    return ends.groupBy("cell").agg(low.alias("lo"), high.alias("hi"))


def _landmarks_of(road: RoadIndex, queries: DataFrame) -> DataFrame:
    """(qid, qlm): the queries' landmark distances."""
    places = queries.select(F.col("qid").cast("long").alias("qid"), "n1", "n2", "len", "off")
    return place_landmarks(places, road.rdist, "qlm").select("qid", "qlm")


def cells_in_range(road: RoadIndex, queries: DataFrame, reach: DataFrame | None = None) -> DataFrame:
    """(qid, cell): the cells that may hold places in range.

    With the nodes that a search reached: the cells of the edges it touches, and the query's own. Without: those
    whose landmark distances do not prove them farther than the radius; no search is made.
    """
    if reach is None:
        gap = F.array_max(F.zip_with(F.arrays_zip("lo", "hi"), "qlm", lambda h, q: F.greatest(h["lo"] - q, q - h["hi"])))
        asked = _landmarks_of(road, queries).join(queries.select(F.col("qid").cast("long").alias("qid"), "radius"), "qid")
        return road.hulls.join(small(stored(asked, "asked"))).where(F.coalesce(gap, F.lit(0)) <= F.col("radius")).select("qid", "cell")
    touched = reach.join(road.net.adj, "node").select("qid", F.least("node", "nbr").alias("n1"), F.greatest("node", "nbr").alias("n2"))
    own = queries.select(F.col("qid").cast("long").alias("qid"), "n1", "n2")
    return touched.unionByName(own).join(road.cells, ["n1", "n2"]).select("qid", "cell").distinct()


def _marks_by_place(road: RoadIndex) -> Broadcast:
    """The landmark distances of all nodes in the order of the shipped adjacency, -1 where unreachable; of a network that fits."""
    ids = road.net.shipped().value.ids
    table = road.rdist.toArrow()
    at = np.searchsorted(ids, nodes := np.asarray(table.column("id"), dtype=np.int64))
    marks = np.full((len(ids), len(road.marks)), -1, np.int64)
    held = (at < len(ids)) & (ids[np.minimum(at, len(ids) - 1)] == nodes)
    flat = [[-1 if d is None else d for d in r] for r in table.column("rdist").to_pylist()]
    marks[at[held]] = np.array(flat, np.int64).reshape(len(nodes), -1)[held]
    return road.rdist.sparkSession.sparkContext.broadcast(marks)


def pursue_targets(road: RoadIndex, queries: DataFrame, unsure: DataFrame, pursued: int = PURSUED) -> DataFrame:
    """(qid, pid, dist, expanded): exact distances, within the radius, of the unsure (qid, pid, n1, n2, len, off, lm).

    One best-first search of a query pursues up to ``pursued`` targets at once; with 1, each target has a search of its own.
    A query with more targets has several searches, so no row holds more.
    """
    shipped, known = road.net.shipped(), _marks_by_place(road)
    sizes = unsure.groupBy("qid").agg(F.ceil(F.count(F.lit(1)) / pursued).alias("parts"))
    some = unsure.select("qid", F.struct("pid", "n1", "n2", "len", "off", "lm").alias("t")).join(sizes, "qid")
    some = some.withColumn("part", F.col("t.pid") if pursued == 1 else F.pmod(F.xxhash64("t.pid"), F.col("parts")))
    wanted = some.groupBy("qid", "part").agg(F.collect_list("t").alias("targets")).drop("part")
    asked = queries.select(F.col("qid").cast("long").alias("qid"), "n1", "n2", "len", "off", F.col("radius").cast("long").alias("radius"))
    schema = pa.schema([("qid", pa.int64()), ("pid", pa.int64()), ("dist", pa.int64()), ("expanded", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        graph, marks = shipped.value, known.value
        for batch in batches:
            for r in batch.to_pylist():
                targets = [(t["n1"], t["n2"], t["len"], t["off"]) for t in r["targets"]]
                columns = list(zip(*(t["lm"] for t in r["targets"]), strict=True))
                spans = [None if None in c else (min(c), max(c)) for c in columns]
                direct = [abs(t[3] - r["off"]) if t[:2] == (r["n1"], r["n2"]) else None for t in targets]
                far, expanded = graph.pursue([(r["n1"], r["off"]), (r["n2"], r["len"] - r["off"])], r["radius"], marks, targets, spans, direct)
                columns = [[r["qid"]] * len(far), [t["pid"] for t in r["targets"]], far, [expanded] * len(far)]
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], schema=schema)

    rows = asked.join(wanted, "qid").repartition(queries.sparkSession.sparkContext.defaultParallelism)
    return rows.mapInArrow(run, "qid long, pid long, dist long, expanded long")


def road_filtered(road: RoadIndex, queries: DataFrame, stages: frozenset[int] = frozenset({1, 2, 3, 4, 5}), verify: str = "multi_target", engine: str = "auto", mode: str = "hull") -> PlanRun:
    """The five-stage plan: cells in range, text candidates, landmark bounds, edit test, exact distances.

    Stages 2 and 3 can be left out. Cells come from the landmark distances of their rims (``hull``, no search) or from a search
    to the radius (``search``). Exact distances come from a search to the radius (``reuse``: stage 1's, if it made one), from
    best-first searches of a query towards all its unsure targets (``multi_target``), or of one search per target
    (``per_target``). A network too large to be sent whole takes ``search`` and ``reuse``, by the engines that need no
    copy. The answer has NULL ``dist`` where the upper bound alone let a point in.
    """
    asked = _asked(queries)
    if not road.net.fits:
        verify = "reuse"
    reach = stored(distances_within(road.net, queries, engine=engine, cells=road.cells), "reach") if mode == "search" else None
    cells = stored(cells_in_range(road, queries, reach), "query_cells")
    if 2 in stages:
        strings = filter_candidates(road.index, queries.withColumn("qid", F.col("qid").cast("long")), cells).select("qid", "cell", "txt")
        candidates = strings.join(road.points, ["cell", "txt"])
    else:
        candidates = cells.join(road.points, "cell")
    rows = candidates.join(asked, "qid")
    if 3 in stages:
        low, high = distance_bounds(F.col("lm"), F.col("qlm"))
        # Two places of one edge may be nearer than any landmark tells, but never farther than both bounds say.
        bounded = rows.join(_landmarks_of(road, queries), "qid").withColumns({"d_lo": low, "d_hi": high})
        bounded = bounded.withColumn("verdict", F.when(F.col("d_hi") <= F.col("radius"), "sure").when(F.col("d_lo") > F.col("radius"), "out").otherwise("unsure"))
    else:
        bounded = rows.withColumn("verdict", F.lit("unsure"))
    near = _near(bounded.where("verdict <> 'out'"))
    near = stored(near.select("qid", "pid", "txt", "edits", "verdict", "n1", "n2", "len", "off", "lm", "q_n1", "q_n2", "q_off", "radius"), "near")
    sure = near.where("verdict = 'sure'").select("qid", "pid", "txt", "edits", F.lit(None).cast("long").alias("dist"))
    unsure = near.where("verdict = 'unsure'")
    held = {"cells": cells, "candidates": rows, "bounded": bounded.where("verdict <> 'out'"), "near": near, "unsure": unsure, "verdicts": bounded}
    if verify == "reuse":
        if reach is None:
            open_ones = queries.join(small(unsure.select("qid").distinct()), "qid", "left_semi")
            reach = stored(distances_within(road.net, open_ones, engine=engine, cells=road.cells), "reach")
        exact = _with_distance(unsure, reach)
    else:
        met = stored(pursue_targets(road, queries, unsure, PURSUED if verify == "multi_target" else 1), "distances")
        held["expanded"] = met
        exact = unsure.join(met.select("qid", "pid", "dist"), ["qid", "pid"])
    found = exact.where(F.col("dist") <= F.col("radius")).select("qid", "pid", "txt", "edits", "dist")
    return PlanRun(sure.unionByName(found), held)


def road_estimate(road: RoadIndex, sketch: DataFrame, sizes: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, estimate): text estimates summed over the cells that may be in range. An addition of ours, and an upper view: cells count whole.

    ``sketch`` and ``sizes`` have a bucket for each cell.
    """
    asked = queries.withColumn("qid", F.col("qid").cast("long"))
    rho = selectivity.lm_estimate(sketch, asked, sizes)
    cells = cells_in_range(road, queries).withColumnRenamed("cell", "bucket")
    found = rho.join(cells, ["qid", "bucket"]).groupBy("qid").agg(F.sum("rho").alias("estimate"))
    return asked.select("qid").join(found, "qid", "left").na.fill(0.0, ["estimate"])


def road_space(road: RoadIndex) -> DataFrame:
    """Values that the plan keeps against those that the plain expansion keeps, and their ratio.

    Plain: five numbers per edge record in both directions and four per point with its string; the
    plan adds landmark distances per node, the cell per edge, and the filter index's lists.
    """
    spark = road.net.edges.sparkSession
    points, nodes = road.points.agg(F.count(F.lit(1)), F.sum(F.length("txt"))).first(), road.net.nodes.count()
    plain = 8 * (road.net.n_edges * 6 + points[0] * 4) + points[1]
    lists = road.index.lists.agg(F.count(F.lit(1))).first()[0]
    strings = road.index.strings.agg(F.count(F.lit(1)), F.sum("len")).first()
    extra = 4 * nodes * max(1, len(road.marks)) + 4 * road.net.n_edges + 4 * lists + 8 * strings[0] + (strings[1] or 0)
    return spark.createDataFrame([(float(plain), float(plain + extra), (plain + extra) / plain)], "plain_bytes double, plan_bytes double, ratio double")
