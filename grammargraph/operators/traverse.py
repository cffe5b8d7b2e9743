"""Traversals and link analysis over edges or packed graphs; every round is materialised."""

from __future__ import annotations

from array import array
from collections import deque
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grammargraph.functions import bits as bt
from grammargraph.functions.flat import Flat
from grammargraph.operators import codecs, pieces
from grammargraph.operators.components import connected_components, materialise

Neighbors = Callable[[DataFrame], DataFrame]
#: Bytes of packed lists that the sequential depth-first search takes into one task.
DFS_BYTES = 2 << 30
#: Edges that a sequential search takes decoded, 4 bytes each; of larger graphs it keeps so many and decodes pieces again.
DECODED = 400_000_000


def of_edges(edges: DataFrame) -> Neighbors:
    """Neighbour lookup by a join, for graphs that are not packed."""
    return lambda nodes: nodes.select("node").join(edges.select(F.col("src").alias("node"), F.col("dst").alias("nbr")), "node")


def of_packed(packed: pieces.Packed) -> Neighbors:
    return lambda nodes: pieces.neighbors(packed, nodes)


def bfs(neighbors: Neighbors, sources: DataFrame, max_depth: int | None = None) -> DataFrame:
    """(node, depth): least number of edges from any of sources(node). Each round expands the last level only."""
    level = materialise(sources.select(F.col("node").cast("long").alias("node")).where("node is not null").distinct().withColumn("depth", F.lit(0)))
    seen, depth = level, 0
    while (max_depth is None or depth < max_depth) and not level.isEmpty():
        depth += 1
        found = neighbors(level).select(F.col("nbr").alias("node")).distinct()
        level = materialise(found.join(seen, "node", "left_anti").withColumn("depth", F.lit(depth)))
        # levels are written once; on long paths they are put together now and then, so that plans stay small
        seen = seen.union(level) if depth % 16 else materialise(seen.union(level))
    return seen


def reach(neighbors: Neighbors, sources: DataFrame) -> DataFrame:
    return bfs(neighbors, sources).select("node")


def wcc(edges: DataFrame) -> DataFrame:
    """(node, component) by the smallest node, directions ignored; nodes with self-loops only are their own component."""
    groups = connected_components(edges, "src", "dst")
    alone = edges.where("src = dst").select(F.col("src").alias("node")).distinct().join(groups, "node", "left_anti")
    return groups.union(alone.select("node", "node"))


def _spread(edges: DataFrame, label: DataFrame) -> DataFrame:
    """(node, color): the smallest label that reaches each node along edges."""
    color = label
    while True:
        sent = edges.join(color.select(F.col("node").alias("src"), "color"), "src").select(F.col("dst").alias("node"), "color")
        best = materialise(color.union(sent).groupBy("node").agg(F.min("color").alias("color")))
        if best.join(color.withColumnRenamed("color", "old"), "node").where("color < old").isEmpty():
            return best
        color = best


def scc(edges: DataFrame) -> DataFrame:
    """(node, component): strongly connected components by their smallest node.

    Nodes without an edge in or out are trimmed. The rest take the smallest node that reaches them as colour;
    what leads back to a colour's own node, inside the colour, is its component. The remainder goes round again.
    """
    pairs = materialise(edges.select("src", "dst").where("src is not null and dst is not null").distinct())
    left = materialise(pairs.select(F.col("src").alias("node")).union(pairs.select("dst")).distinct())
    done: list[DataFrame] = []
    while not left.isEmpty():
        while True:  # trim
            real = pairs.where("src <> dst")
            both = real.select(F.col("src").alias("node")).distinct().join(real.select(F.col("dst").alias("node")).distinct(), "node", "left_semi")
            single = materialise(left.join(both, "node", "left_anti"))
            if single.isEmpty():
                break
            done.append(single.select("node", F.col("node").alias("component")))
            left = materialise(left.join(single, "node", "left_anti"))
            pairs = materialise(pairs.join(left.withColumnRenamed("node", "src"), "src", "left_semi").join(left.withColumnRenamed("node", "dst"), "dst", "left_semi"))
        if left.isEmpty():
            break
        color = _spread(pairs, left.select("node", F.col("node").alias("color")))
        colored = pairs.join(color.select(F.col("node").alias("src"), F.col("color").alias("c")), "src").join(color.select(F.col("node").alias("dst"), F.col("color").alias("d")), "dst").where("c = d")
        back = materialise(colored.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
        found = materialise(color.where("node = color"))
        level, rounds = found, 0
        while not level.isEmpty():
            more = back.join(level.select(F.col("node").alias("src"), "color"), "src").select(F.col("dst").alias("node"), "color").distinct()
            level = materialise(more.join(found, "node", "left_anti"))
            rounds += 1
            found = found.union(level) if rounds % 16 else materialise(found.union(level))
        done.append(found.select("node", F.col("color").alias("component")))
        left = materialise(left.join(found, "node", "left_anti"))
        pairs = materialise(pairs.join(left.withColumnRenamed("node", "src"), "src", "left_semi").join(left.withColumnRenamed("node", "dst"), "dst", "left_semi"))
    if not done:
        return left.select("node", F.col("node").alias("component"))
    out = done[0]
    for d in done[1:]:
        out = out.union(d)
    return out


def dfs(packed: pieces.Packed) -> DataFrame:
    """(node, number, parent): preorder of the whole graph, neighbours by rising id, restarts at the smallest unvisited."""
    return search(packed, breadth=False)


def search(packed: pieces.Packed, breadth: bool) -> DataFrame:
    """(node, number, parent): depth-first preorder, or breadth-first order, of the whole graph with restarts.

    The order is sequential by nature, so the packed lists (not the edges) go into one task; above DFS_BYTES
    it is refused. Targets that have no list of their own are visited as leaves.
    """
    total, m = packed.blobs.select(F.sum(F.length("blob")), F.sum("edges")).first()
    if (total or 0) > DFS_BYTES:
        raise ValueError(f"{total} bytes of packed lists: too many for a sequential search, use bfs() from given sources")
    codec, whole = packed.codec, (m or 0) <= DECODED

    def run(table: pa.Table) -> pa.Table:
        rows = sorted(table.to_pylist(), key=lambda r: r["first_node"])
        opened = [(r["first_node"], codecs.nodes_of(*loaded), *loaded) for r in rows if (loaded := bt.load(r["blob"]))]
        node, parent, names = _ordered(codec, opened, breadth) if whole else _walked(codec, opened, breadth)
        above = np.array(parent, np.int64)
        up = pa.array(names[above] if len(names) else above, pa.int64(), mask=above < 0)
        return pa.table({"node": pa.array(names[node], pa.int64()), "number": pa.array(np.arange(len(node)), pa.int64()), "parent": up})

    one = packed.blobs.select(F.lit(0).alias("g"), "first_node", "blob")
    return one.groupBy("g").applyInArrow(run, "node long, number long, parent long")


def _numbered(codec, opened: list) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(names, roots, offsets, targets): all lists decoded, nodes as places in the sorted names, targets rising."""
    names = np.unique(np.concatenate([np.empty(0, np.int64), *[nodes for _, nodes, _, _ in opened]]))
    parts = []
    for _, nodes, meta, arrays in opened:
        lists = codec.read(meta, arrays, np.arange(len(nodes)))
        seen, place = np.unique(lists.values, return_inverse=True)
        parts.append((nodes, lists.sizes, seen, place.astype(np.int32)))
        names = np.union1d(names, seen)
    size, targets, roots = np.zeros(len(names), np.int64), [], []
    for i, (nodes, sizes, seen, place) in enumerate(parts):
        source, target = np.searchsorted(names, nodes), np.searchsorted(names, seen).astype(np.int32)[place]
        np.add.at(size, source, sizes)  # a hub has several rows
        owner = np.repeat(source, sizes)
        if ((owner[1:] == owner[:-1]) & (target[1:] < target[:-1])).any():
            target = target[np.lexsort((target, owner))]
        targets.append(target)
        roots.append(source)
        parts[i] = None
    join = lambda x: np.concatenate(x) if x else np.empty(0, np.int32)
    return names, join(roots), np.concatenate(([0], np.cumsum(size))), join(targets)


def _ordered(codec, opened: list, breadth: bool) -> tuple:
    """(order, parents, names) of a search over numbered nodes: places in names, -1 above a root."""
    names, roots, offsets, targets = _numbered(codec, opened)
    ends, flat = array("q", offsets.tobytes()), array("i", targets.tobytes())
    del targets
    seen, order, parent = bytearray(len(names)), array("i"), array("i")
    for root in array("i", roots.astype(np.int32).tobytes()):
        if seen[root]:
            continue
        seen[root] = 1
        at = len(order)
        order.append(root)
        parent.append(-1)
        if breadth:
            while at < len(order):
                v = order[at]
                at += 1
                for w in flat[ends[v] : ends[v + 1]]:
                    if not seen[w]:
                        seen[w] = 1
                        order.append(w)
                        parent.append(v)
            continue
        path, rest = [root], [iter(flat[ends[root] : ends[root + 1]])]
        while path:
            v = path[-1]
            for w in rest[-1]:
                if not seen[w]:
                    seen[w] = 1
                    order.append(w)
                    parent.append(v)
                    if ends[w] < ends[w + 1]:
                        path.append(w)
                        rest.append(iter(flat[ends[w] : ends[w + 1]]))
                        break
            else:
                path.pop()
                rest.pop()
    return np.frombuffer(order, np.int32), np.frombuffer(parent, np.int32), names


def _walked(codec, opened: list, breadth: bool) -> tuple:
    """The same over nodes by name, for lists that a task cannot hold decoded."""
    firsts = [o[0] for o in opened]
    kept: dict[int, Flat] = {}

    def targets(v: int) -> list[int]:
        p = int(np.searchsorted(firsts, v, "right")) - 1
        if p < 0:
            return []
        _, nodes, meta, arrays = opened[p]
        if p not in kept:  # pieces stay decoded as long as there is room, the oldest go first
            kept[p] = codec.read(meta, arrays, np.arange(len(nodes)))
            while len(kept) > 1 and sum(len(x.values) for x in kept.values()) > DECODED:
                kept.pop(next(iter(kept)))
        lists, low, high = kept[p], *np.searchsorted(nodes, [v, v + 1])
        # a hub has several rows
        return np.sort(lists.values[lists.offsets[low] : lists.offsets[high]]).tolist()

    number: dict[int, int] = {}
    parent: list[int] = []
    for root in [v for o in opened for v in o[1].tolist()]:
        waiting = deque([(root, -1)])
        while waiting:
            v, up = waiting.popleft() if breadth else waiting.pop()
            if v in number:
                continue
            number[v] = len(number)
            parent.append(up)
            waiting.extend((w, number[v]) for w in (targets(v) if breadth else reversed(targets(v))) if w not in number)
    names = np.fromiter(number, np.int64, len(number))
    return np.arange(len(names)), parent, names


def induced(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """Edges with both ends in nodes(node)."""
    return edges.join(nodes.select(F.col("node").alias("src")), "src", "left_semi").join(nodes.select(F.col("node").alias("dst")), "dst", "left_semi")


def root_set(edges: DataFrame, roots: DataFrame) -> DataFrame:
    """(node): the roots, what they point to and what points to them."""
    out = edges.join(roots.select(F.col("node").alias("src")), "src", "left_semi").select(F.col("dst").alias("node"))
    into = edges.join(roots.select(F.col("node").alias("dst")), "dst", "left_semi").select(F.col("src").alias("node"))
    return roots.select("node").union(out).union(into).distinct()


def hits(edges: DataFrame, rounds: int = 3) -> DataFrame:
    """(node, hub, authority) after some rounds from equal scores, each normalised to length one."""
    def unit(scores: DataFrame, name: str) -> DataFrame:
        norm = scores.agg(F.sqrt(F.sum(F.col(name) * F.col(name))).alias("_z"))
        return materialise(scores.crossJoin(F.broadcast(norm)).select("node", (F.col(name) / F.col("_z")).alias(name)))

    hub = edges.select(F.col("src").alias("node")).distinct().withColumn("hub", F.lit(1.0))
    authority = None
    for _ in range(rounds):
        authority = unit(edges.join(hub.withColumnRenamed("node", "src"), "src").groupBy(F.col("dst").alias("node")).agg(F.sum("hub").alias("authority")), "authority")
        hub = unit(edges.join(authority.withColumnRenamed("node", "dst"), "dst").groupBy(F.col("src").alias("node")).agg(F.sum("authority").alias("hub")), "hub")
    return hub.join(authority, "node", "full").select("node", F.coalesce("hub", F.lit(0.0)).alias("hub"), F.coalesce("authority", F.lit(0.0)).alias("authority"))


def mutual(edges: DataFrame) -> DataFrame:
    """Edges whose reverse is an edge, too."""
    return edges.select("src", "dst").intersect(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))


def triangles(edges: DataFrame) -> DataFrame:
    """(a, b, c), a < b < c, that are joined pairwise in any direction."""
    low = edges.where("src <> dst").select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct()
    ab, bc = low, low.select(F.col("a").alias("b"), F.col("b").alias("c"))
    return ab.join(bc, "b").join(low.select("a", F.col("b").alias("c")), ["a", "c"], "left_semi").select("a", "b", "c")
