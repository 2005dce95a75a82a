"""Minimum-cost-flow resharding.

The old shards' sizes and the new shards' capacities make a transport problem: a unit that stays
costs nothing, one that moves costs its bytes. Old shards are cut into a fixed number of blocks by a
hash of the row; the flow says how many bytes go from where to where, blocks are chosen for it, and
only the files of shards that lose or gain a block need writing anew. The driver sees blocks, whose
number does not grow with the data; rows only ever meet their own block's entry.

Size is the UTF-8 bytes of the text (none for null) plus 16. Null ids, empty texts, equal and
repeated rows are rows like any other. No rows: nothing to move. Shards may stay empty where there
are fewer rows than shards.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import cut, escaped, free_name, octets

ROW_BYTES = 16
#: Blocks that an old shard is cut into.
BLOCKS = 1024
#: Rows of a file, about.
ROWS_A_FILE = 100_000


def min_cost_flow(supply: list[int], room: list[int], cost: list[list[int]]) -> list[dict[int, int]]:
    """Flow from each source to the sinks that moves all supply at the least cost.

    Successive shortest paths with potentials (Dijkstra) on the two-sided graph; all supply must fit.
    """
    n, m = len(supply), len(room)
    if sum(supply) > sum(room):
        raise ValueError("the new shards cannot hold what the old ones have")
    flow: list[dict[int, int]] = [{} for _ in range(n)]
    left, free = list(supply), list(room)
    pot = [0] * (n + m)
    sent_to: list[set[int]] = [set() for _ in range(m)]
    for s in range(n):
        while left[s]:
            dist, back, heap = {s: 0}, {}, [(0, s)]
            done: set[int] = set()
            end = -1
            while heap:
                d, u = heapq.heappop(heap)
                if u in done:
                    continue
                done.add(u)
                if u >= n and free[u - n]:
                    end = u
                    break
                edges = [(n + j, cost[u][j]) for j in range(m)] if u < n else [(i, -cost[i][u - n]) for i in sent_to[u - n]]
                for v, c in edges:
                    nd = d + c + pot[u] - pot[v]
                    if nd < dist.get(v, 1 << 62):
                        dist[v], back[v] = nd, u
                        heapq.heappush(heap, (nd, v))
            for v in done:
                pot[v] += dist[v] - dist[end]
            path = [end]
            while path[-1] != s:
                path.append(back[path[-1]])
            path.reverse()
            much = min(left[s], free[end - n], *(flow[path[k + 1]][path[k] - n] for k in range(1, len(path) - 1, 2)), 1 << 62)
            for k in range(len(path) - 1):
                u, v = path[k], path[k + 1]
                if u < n:
                    flow[u][v - n] = flow[u].get(v - n, 0) + much
                    sent_to[v - n].add(u)
                else:
                    flow[v][u - n] -= much
                    if not flow[v][u - n]:
                        del flow[v][u - n]
                        sent_to[u - n].discard(v)
            left[s] -= much
            free[end - n] -= much
    return flow


@dataclass(frozen=True)
class Block:
    old: int
    block: int
    size: int
    rows: int


def plan(blocks: list[Block], shards: int) -> dict[tuple[int, int], int]:
    """New shard of each block: capacities as equal as can be, bytes moved as few as can be.

    The flow gives amounts; whole blocks are chosen to meet them, large ones first, so a shard is
    off its capacity by no more than about its smallest blocks.
    """
    total = sum(b.size for b in blocks)
    room = [total // shards + (j < total % shards) for j in range(shards)]
    olds = sorted({b.old for b in blocks})
    supply = [sum(b.size for b in blocks if b.old == o) for o in olds]
    cost = [[int(o != j) for j in range(shards)] for o in olds]
    flow = min_cost_flow(supply, room, cost)
    to: dict[tuple[int, int], int] = {}
    free = list(room)
    loose: list[Block] = []
    for o, out in zip(olds, flow, strict=True):
        # What must go from here is met first by the largest blocks that still fit the flow.
        own = sorted((b for b in blocks if b.old == o), key=lambda b: (-b.size, b.block))
        want = {j: f for j, f in out.items() if j != o}
        for b in own:
            fits = [(f, -j) for j, f in want.items() if f >= b.size]
            if fits:
                j = -max(fits)[1]
                want[j] -= b.size
                to[b.old, b.block] = j
                free[j] -= b.size
            elif 0 <= o < shards and free[o] >= b.size:
                to[b.old, b.block] = o
                free[o] -= b.size
            else:
                loose.append(b)
    for b in sorted(loose, key=lambda b: (-b.size, b.old, b.block)):
        j = max(range(shards), key=lambda j: (free[j], -j))
        to[b.old, b.block] = j
        free[j] -= b.size
    return to


def _of_row(old_shard) -> dict:
    """What a row is known by: its id, size and checksum, and its old shard, -1 for null."""
    return {
        "doc_id": F.col("doc_id").cast("long"),
        "size": octets(F.col("text")) + ROW_BYTES,
        "text_crc32": F.crc32(F.coalesce(F.col("text"), F.lit("")).cast("binary")),
        "old": F.coalesce(old_shard.cast("int"), F.lit(-1)),
    }


def _block(blocks: int) -> dict:
    text = F.coalesce(F.col("text"), F.lit("")).cast("binary")
    return {"block": F.pmod(F.xxhash64("doc_id", text), F.lit(blocks)).cast("int")}


def sized(docs: DataFrame, old_shard, blocks: int = BLOCKS) -> DataFrame:
    """(doc_id, size, text_crc32, old, block) of every row; ``old_shard`` is a column of ``docs``,
    and a row of none (null) comes from outside: shard -1."""
    return docs.select(*[c.alias(k) for k, c in (_of_row(old_shard) | _block(blocks)).items()])


def _places(rows: DataFrame, shards: int) -> list[tuple[int, int, int, int]]:
    """(old, block, shard, first slot) of every block: a fixed number for each old shard."""
    seen = rows.groupBy("old", "block").agg(F.sum("size").alias("size"), F.count(F.lit(1)).alias("n")).collect()
    blocks = sorted((Block(r.old, r.block, r["size"], r.n) for r in seen), key=lambda b: (b.old, b.block))
    to = plan(blocks, shards) if blocks else {}
    base, at = [], [0] * shards
    for b in blocks:
        j = to[b.old, b.block]
        base.append((b.old, b.block, j, at[j]))
        at[j] += b.rows
    return base


_PLACE = "old int, block int, shard int, base long"
_ORDER = ("doc_id", "text_crc32", "size")


def reshard(rows: DataFrame, shards: int) -> DataFrame:
    """Adds shard and slot to ``rows(doc_id, size, text_crc32, old, block)``, which is read twice.

    Slots are gapless in each shard from 0: blocks lie one after another, rows in a block by id.
    """
    places = rows.sparkSession.createDataFrame(_places(rows, shards), _PLACE)
    ranked = rows.withColumn("rank", F.row_number().over(Window.partitionBy("old", "block").orderBy(*_ORDER)) - 1)
    placed = ranked.join(F.broadcast(places), ["old", "block"])
    return placed.withColumn("slot", F.col("base") + F.col("rank")).drop("base", "rank")


def resharded(docs: DataFrame, old_shard, shards: int, path: str, blocks: int = BLOCKS) -> DataFrame:
    """Solves the flow, writes the files of the shards that lose or gain a block under ``path``, and
    returns every row of ``docs`` with its shard and slot: those of written shards as read back from
    there, the others from where they are.

    Shard and slot are those of ``reshard``. A block says where its rows go, so a text is shuffled
    once, to the task that writes it, and no row is looked up again. Columns named shard or slot
    stay: the new ones then get an underscore. Files of a shard are ordered by slot in themselves.
    """
    shard, slot = free_name(docs, "shard"), free_name(docs, "slot")
    key = sized(docs, old_shard, blocks)
    places = _places(key.select("old", "block", "size"), shards)
    moved = sorted({j for o, _, n, _ in places if o != n for j in (o, n) if j >= 0})
    known = _of_row(old_shard) | _block(blocks)
    own = {c: free_name(docs, f"p_{c}") for c in (*known, "base", "part")}
    base, part = own["base"], own["part"]
    to = docs.sparkSession.createDataFrame(places, _PLACE)
    to = to.select(F.col("old").alias(own["old"]), F.col("block").alias(own["block"]), F.col("shard").alias(shard), F.col("base").alias(base))
    rows = docs.select("*", *[c.alias(own[k]) for k, c in known.items()]).join(F.broadcast(to), [own["old"], own["block"]])

    def ranked(rows: DataFrame, by: list[str]) -> DataFrame:
        order = Window.partitionBy(*by, own["old"], own["block"]).orderBy(*[own[c] for c in _ORDER])
        rows = rows.withColumn(slot, F.col(base) + F.row_number().over(order) - 1)
        return rows.select(*[F.col(escaped(c)) for c in docs.columns], shard, slot)

    # Blocks that start near each other in a shard share a task.
    new = rows.where(F.col(shard).isin(moved)).withColumn(part, F.floor(F.col(base) / ROWS_A_FILE))
    new = ranked(new.repartition(shard, part), [shard, part]).sortWithinPartitions(shard, slot)
    new.write.partitionBy(shard).mode("overwrite").parquet(path)
    back = docs.sparkSession.read.schema(new.schema).parquet(path).select(*[F.col(escaped(c)) for c in new.columns])
    return back.unionByName(ranked(rows.where(~F.col(shard).isin(moved)), []))


def _numbered(df: DataFrame, by: list[str], name: str) -> DataFrame:
    return df.withColumn(name, F.row_number().over(Window.partitionBy(*by).orderBy(F.lit(0))))


def rewrite(docs: DataFrame, placed: DataFrame, path: str, old_shard=None) -> DataFrame:
    """Writes the rows of the shards that lose or gain a row under ``path``, a folder for each, and
    returns (shard, n_rows, n_bytes) of those; other shards' files can stay as they are.

    A row is found again by id, size and checksum, null ids among them; of rows equal in these each
    takes one of their places. Where such rows lie in several old shards, ``old_shard`` says in which,
    as it did in ``sized``. Columns named shard or slot stay: the new ones then get an underscore.
    """
    key = ["doc_id", "size", "text_crc32"] + (["old"] if old_shard is not None else [])
    moved = placed.where(F.col("old") != F.col("shard"))
    hit = moved.select(F.col("old").alias("shard")).union(moved.select("shard")).distinct()
    rows = _numbered(placed, key, "nth").join(F.broadcast(hit), "shard", "left_semi")
    names: dict[str, str] = {}
    used = docs
    for c in (*key, "nth", "shard", "slot"):
        names[c] = free_name(used, c if c in ("shard", "slot") else f"r_{c}")
        used = used.withColumn(names[c], F.lit(None))
    own = _of_row(F.lit(0) if old_shard is None else old_shard)
    keyed = docs.select("*", *[own[k].alias(names[k]) for k in key])
    keyed = _numbered(keyed, [names[c] for c in key], names["nth"])
    places = rows.select(*[F.col(c).alias(f"to_{c}") for c in (*key, "nth", "shard", "slot")])
    met = [F.col(names[c]).eqNullSafe(F.col(f"to_{c}")) for c in (*key, "nth")]
    full = keyed.join(places, met).select(*[F.col(escaped(c)) for c in docs.columns], *[F.col(f"to_{c}").alias(names[c]) for c in ("shard", "slot")])
    full = full.repartition(names["shard"], F.floor(F.col(names["slot"]) / ROWS_A_FILE)).sortWithinPartitions(names["shard"], names["slot"])
    full.write.partitionBy(names["shard"]).mode("overwrite").parquet(path)
    return rows.groupBy("shard").agg(F.count(F.lit(1)).alias("n_rows"), F.sum("size").alias("n_bytes"))
