"""Minimum-cost-flow resharding.

Old shards hold bytes, new shards have capacities. A flow network gives the transfers that move the fewest bytes: source -> old shards -> new shards -> sink, with no cost on the arc from an old shard to
the new one of its name, and a cost of 1 a byte by way of a hub that joins all others, so that arcs grow with the shards and not with their pairs. Costs given by pair have an arc each instead.
Transfers are filled with blocks, a block being the rows of a shard with the same id hash modulo BLOCKS: only of shards that give bytes away, and shard by shard on the executors.
The plan, a table of their blocks, is joined to the rows; only files of shards that gain or lose blocks are written again, to a fresh folder whose manifest names the files of the others.

A row's size is its text's bytes, null and empty texts having none; a very long text is one row like others. A null shard is a shard of its own (named ""); rows with a null id are one block of their shard, rows
that repeat an id stay together. An empty table has an empty plan. Capacities smaller than the data in all are an error. As blocks are whole, a transfer may differ from the flow's by less than one
block of its shard. Ids may be of any type; old_shard, new_shard and moved are added, and columns of the input by these names get ``_in`` at their end.
"""

from __future__ import annotations

import heapq
from collections import defaultdict, deque

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import BROADCAST_IDS, id_of, keyed_join, materialise, shared_dir, unpacked

BLOCKS, NEW_SHARDS, ROOM = 256, 4, 1.05
PLAN = "__shard STRING, __block INT, __to STRING"


class Network:
    """Arcs with room and price; the cheapest flow by the primal-dual way: shortest distances, then a blocking flow over all arcs on shortest paths at once, so that the rounds follow the distinct path costs."""

    def __init__(self, nodes: int):
        self.to, self.room, self.price, self.out = [], [], [], [[] for _ in range(nodes)]

    def arc(self, u: int, v: int, most: int, each: int = 0) -> int:
        if each < 0:
            raise ValueError("costs are not negative")
        for a, b, r, c in ((u, v, most, each), (v, u, 0, -each)):
            self.out[a].append(len(self.to))
            self.to.append(b)
            self.room.append(r)
            self.price.append(c)
        return len(self.to) - 2

    def send(self, s: int, t: int, amount: int) -> None:
        potential = [0] * len(self.out)
        while amount:
            far: list = [None] * len(self.out)
            far[s], heap = 0, [(0, s)]
            while heap:
                d, u = heapq.heappop(heap)
                if d > far[u]:
                    continue
                for e in self.out[u]:
                    v = self.to[e]
                    if self.room[e] and (far[v] is None or d + self.price[e] + potential[u] - potential[v] < far[v]):
                        far[v] = d + self.price[e] + potential[u] - potential[v]
                        heapq.heappush(heap, (far[v], v))
            if far[t] is None:
                raise ValueError("some bytes can reach no shard with room")
            potential = [p + (far[t] if d is None else min(d, far[t])) for p, d in zip(potential, far)]
            while amount and (pushed := self._blocking(s, t, amount, potential)):
                amount -= pushed

    def _blocking(self, s: int, t: int, amount: int, potential: list[int]) -> int:
        """A blocking flow over arcs without reduced cost, by levels from the source."""
        free = lambda u, e: self.room[e] and self.price[e] + potential[u] == potential[self.to[e]]
        level = {s: 0}
        queue = deque([s])
        while queue:
            u = queue.popleft()
            for e in self.out[u]:
                if self.to[e] not in level and free(u, e):
                    level[self.to[e]] = level[u] + 1
                    queue.append(self.to[e])
        if t not in level:
            return 0
        at, total, path = [0] * len(self.out), 0, []
        while amount:
            u = self.to[path[-1]] if path else s
            if u == t:
                push = min(amount, *(self.room[e] for e in path))
                for e in path:
                    self.room[e] -= push
                    self.room[e ^ 1] += push
                amount -= push
                total += push
                full = next((k for k, e in enumerate(path) if not self.room[e]), 0)
                del path[full:]
                continue
            while at[u] < len(self.out[u]):
                e = self.out[u][at[u]]
                if level.get(self.to[e], -1) == level[u] + 1 and free(u, e):
                    path.append(e)
                    break
                at[u] += 1
            else:
                if not path:
                    break
                path.pop()
                v = self.to[path[-1]] if path else s
                at[v] += 1
        return total


def min_cost_flow(supply: list[int], capacity: list[int], cost: dict[tuple[int, int], int]) -> dict[tuple[int, int], int]:
    """The cheapest way to send every supply within the capacities over the arcs of ``cost``."""
    if sum(supply) > sum(capacity):
        raise ValueError(f"{sum(supply)} bytes don't fit in capacities of {sum(capacity)}")
    n, m = len(supply), len(capacity)
    net = Network(n + m + 2)
    for i, x in enumerate(supply):
        net.arc(n + m, i, x)
    for j, x in enumerate(capacity):
        net.arc(n + j, n + m + 1, x)
    at = {(i, j): net.arc(i, n + j, supply[i], c) for (i, j), c in sorted(cost.items())}
    net.send(n + m, n + m + 1, sum(supply))
    return {k: net.room[e ^ 1] for k, e in at.items() if net.room[e ^ 1]}


def hub_flow(sizes: dict[str, int], capacity: dict[str, int]) -> dict[tuple[str, str], int]:
    """The flow that moves the fewest bytes: a shard's own place costs nothing, any other 1 a byte. Arcs are linear in the shards."""
    if sum(sizes.values()) > sum(capacity.values()):
        raise ValueError(f"{sum(sizes.values())} bytes don't fit in capacities of {sum(capacity.values())}")
    old, new = sorted(sizes), sorted(capacity)
    n, m = len(old), len(new)
    place = {b: n + j for j, b in enumerate(new)}
    hub, s, t = n + m, n + m + 1, n + m + 2
    net, own, leave, enter = Network(n + m + 3), {}, {}, {}
    for i, a in enumerate(old):
        net.arc(s, i, sizes[a])
        leave[a] = net.arc(i, hub, sizes[a], 1)
        if a in place:
            own[a] = net.arc(i, place[a], sizes[a])
    for b in new:
        enter[b] = net.arc(hub, place[b], capacity[b])
        net.arc(place[b], t, capacity[b])
    net.send(s, t, sum(sizes.values()))
    flow = {(a, a): net.room[e ^ 1] for a, e in own.items() if net.room[e ^ 1]}
    # what goes in and out of the hub is paired off in order
    takers = [[b, net.room[e ^ 1]] for b, e in enter.items() if net.room[e ^ 1]]
    k = 0
    for a, e in leave.items():
        left = net.room[e ^ 1]
        while left:
            x = min(left, takers[k][1])
            flow[a, takers[k][0]] = flow.get((a, takers[k][0]), 0) + x
            takers[k][1] -= x
            left -= x
            k += not takers[k][1]
    return flow


def fill_with_blocks(blocks: list[tuple[int, int]], wants: list[tuple[str, int]], stay: str | None) -> dict[int, str]:
    """block -> new shard for one shard's blocks (number, size): the largest that fit first; then small ones where that brings a transfer nearer to its size. stay: the shard that keeps the rest, if it goes on."""
    to, need = {}, dict(sorted(wants, key=lambda w: (-w[1], w[0])))
    rest = sorted(blocks, key=lambda x: (-x[1], x[0]))
    for j in need:
        left = []
        for b, size in rest:
            if 0 < size <= need[j]:
                to[b] = j
                need[j] -= size
            else:
                left.append((b, size))
        rest = left
    while rest:
        b, size = rest.pop()
        j = max(need, key=lambda x: (need[x], x), default=stay)
        if stay is not None and (j is None or size == 0 or 2 * need[j] <= size):
            to[b] = stay
        else:
            to[b] = j
            need[j] -= size
    return to


def shard_name(shard: Column) -> Column:
    return F.coalesce(shard.cast("string"), F.lit(""))


def block_of(docs: DataFrame, id_col: str) -> Column:
    return F.pmod(F.xxhash64(id_of(docs, id_col)), F.lit(BLOCKS)).cast("int")


def default_capacities(sizes: dict[str, int], more: int = NEW_SHARDS, room: float = ROOM) -> dict[str, int]:
    """Equal capacities of the old shards and ``more`` new ones, with some room over the data."""
    names = [*sorted(sizes), *(f"new-{k}" for k in range(more))]
    return dict.fromkeys(names, int(sum(sizes.values()) * room / len(names)) + 1) if names else {}


def plan(docs: DataFrame, shard_col: str = "source", capacities: dict[str, int] | None = None, cost: dict[tuple[str, str], int] | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """PLAN rows: the new shard of every block of the shards that give bytes away; all other shards stay. ``cost`` gives old-new arcs and their costs a byte; by default a shard's own place costs 0 and others 1.

    To the driver come the shards' sizes only; the blocks of a shard are placed by one task.
    """
    spark = docs.sparkSession
    sized = docs.select(shard_name(F.col(shard_col)).alias("shard"), block_of(docs, id_col).alias("block"), F.coalesce(F.octet_length(text_col), F.lit(0)).cast("bigint").alias("size"))
    blocks = materialise(sized.groupBy("shard", "block").agg(F.sum("size").alias("size")))
    sizes = {r.shard: r.size for r in blocks.groupBy("shard").agg(F.sum("size").alias("size")).collect()}
    capacity = capacities or default_capacities(sizes)
    if cost is None:
        flow = hub_flow(sizes, capacity)
    else:
        old, new = sorted(sizes), sorted(capacity)
        found = min_cost_flow([sizes[a] for a in old], [capacity[b] for b in new], {(old.index(a), new.index(b)): c for (a, b), c in cost.items() if a in sizes})
        flow = {(old[i], new[j]): x for (i, j), x in found.items()}
    wants = defaultdict(list)
    for (a, b), x in sorted(flow.items()):
        if a != b:
            wants[a].append((b, x))
    for a in sizes:  # a shard without bytes whose name isn't among the new ones
        if a not in capacity and a not in wants:
            wants[a].append((min(capacity), 0))
    moving = spark.createDataFrame([(a, w, a if a in capacity else None) for a, w in wants.items()], "shard STRING, wants ARRAY<STRUCT<to: STRING, bytes: BIGINT>>, stay STRING")

    def place(rows: pd.DataFrame) -> pd.DataFrame:
        first = rows.iloc[0]
        to = fill_with_blocks(list(zip(rows["block"].tolist(), rows["size"].tolist())), [(w["to"], w["bytes"]) for w in first["wants"]], first["stay"])
        return pd.DataFrame({"__shard": first["shard"], "__block": list(to), "__to": list(to.values())})

    own = moving if len(wants) > BROADCAST_IDS else F.broadcast(moving)
    return materialise(blocks.join(own, "shard").groupBy("shard").applyInPandas(place, PLAN))


def apply_plan(docs: DataFrame, moves: DataFrame, shard_col: str = "source", id_col: str = "doc_id") -> DataFrame:
    """All columns of documents, old_shard, new_shard and moved. A map-side join, as long as the plan's size allows it."""
    small = moves.count() <= BROADCAST_IDS
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), shard_name(F.col(f"`{shard_col}`")).alias("__shard"), block_of(docs, id_col).alias("__block"))
    rows = rows.join(F.broadcast(moves) if small else moves, ["__shard", "__block"], "left").withColumn("__to", F.coalesce("__to", "__shard"))
    return unpacked(rows.withColumns({"old_shard": F.col("__shard"), "new_shard": F.col("__to"), "moved": F.col("__shard") != F.col("__to")}), "old_shard", "new_shard", "moved")


def touched_shards(moves: DataFrame) -> DataFrame:
    """(new_shard): the shards that gain or lose blocks."""
    return moves.filter("__shard <> __to").select(F.explode(F.array("__shard", "__to")).alias("new_shard")).distinct()


def rewrite(resharded: DataFrame, folder: str, touched: DataFrame) -> None:
    """Write the files of the touched shards below the fresh ``folder``, by shard. Untouched shards aren't read into it.

    A folder that exists is an error, as nothing of a store may be overwritten. The directories are named by __shard; new_shard stays a column.
    """
    keyed_join(resharded, touched, "new_shard", "left_semi", touched.count()).select(*[F.col(f"`{c}`") for c in resharded.columns], F.col("new_shard").alias("__shard")).write.partitionBy("__shard").parquet(folder)


def reshard(docs: DataFrame, folder: str, shard_col: str = "source", id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """Rewrite the affected shards of documents below ``folder`` and read all rows back: theirs from the new files, the others' from where they are.

    ``folder``/manifest has (shard, path) rows: the directory of the rewritten shards, or an input file that still holds rows of an untouched one.
    """
    spark = docs.sparkSession
    moves = plan(docs, shard_col, id_col=id_col, text_col=text_col, **options)
    touched = materialise(touched_shards(moves))
    n = touched.count()
    labelled = apply_plan(docs, moves, shard_col, id_col)
    columns = [F.col(f"`{c}`") for c in labelled.columns]
    kept = keyed_join(labelled, touched, "new_shard", "left_anti", n).select(*columns)
    files = docs.select(shard_name(F.col(f"`{shard_col}`")).alias("new_shard"), F.input_file_name().alias("path")).distinct()
    old = keyed_join(files, touched, "new_shard", "left_anti", n).select(F.col("new_shard").alias("shard"), "path")
    touched.select(F.col("new_shard").alias("shard"), F.lit(f"{folder}/shards").alias("path")).unionByName(old).write.parquet(f"{folder}/manifest")
    if not n:
        return kept
    rewrite(labelled, f"{folder}/shards", touched)
    return spark.read.schema(labelled.schema).parquet(f"{folder}/shards").select(*columns).unionByName(kept)


def resharded_documents(docs: DataFrame) -> DataFrame:
    """The query: every document with its old and new shard, sources being the old shards, read from the shared folder once the affected shards are rewritten."""
    return reshard(docs, shared_dir(docs.sparkSession))
