"""Sharding on a consistent-hash ring with virtual nodes and bounded loads.

The ring has a fixed number of cells. A document's cell follows from its id and
text; every virtual node owns the cells that end at it, going clockwise. A shard
takes documents in ring order until its bound is reached; what is left over
continues clockwise to the next virtual node whose shard has room.

Only the load of each cell reaches the driver (a fixed number of rows, whatever
the input), where the overflow is walked; documents are then placed by their
prefix load within the cell.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from orbits.llm.text import digest, pack
from orbits.storage import store

CELLS = 1 << 14
VIRTUAL_NODES = 96
LAWS = ("rows", "bytes", "key")


def nodes(shards: int, virtual: int = VIRTUAL_NODES, cells: int = CELLS) -> list[tuple[int, int]]:
    """(cell, shard) of every virtual node, clockwise. A shard's nodes don't depend on how many shards there are,
    but where two want one cell the later shard moves on, so that shards added later displace none."""
    taken: dict[int, int] = {}
    for shard in range(shards):
        for v in range(virtual):
            cell = int(hashlib.md5(f"shard {shard} node {v}".encode()).hexdigest()[:12], 16) % cells
            while cell in taken:
                cell = (cell + 1) % cells
            taken[cell] = shard
    return sorted(taken.items())


def owners(shards: int, virtual: int = VIRTUAL_NODES, cells: int = CELLS) -> list[int]:
    """Index into nodes() of the first virtual node at or after each cell."""
    ring, out, at = nodes(shards, virtual, cells), [], 0
    for cell in range(cells):
        while at < len(ring) and ring[at][0] < cell:
            at += 1
        out.append(at % len(ring))
    return out


def overflow(loads: dict[int, int], bounds: list[int], virtual: int = VIRTUAL_NODES, cells: int = CELLS) -> list[tuple[int, int, int, int]]:
    """(cell, from, to, shard): which stretch of each cell's load a shard takes, cells in ring order.
    The bounds together hold at least the whole load."""
    shards = len(bounds)
    ring, first = nodes(shards, virtual, cells), owners(shards, virtual, cells)
    room, out = list(bounds), []
    for cell in sorted(loads):
        low, left, at = 0, loads[cell], first[cell]
        while left > 0:
            shard = ring[at][1]
            if take := min(left, room[shard]):
                out.append((cell, low, low + take, shard))
                room[shard] -= take
                low, left = low + take, left - take
            at = (at + 1) % len(ring)
    return out


#: Rows that one cell is meant to hold where bounds hold, and the most cells: their loads reach the driver.
CELL_ROWS, MOST_CELLS = 1 << 16, 1 << 20


def cells_for(rows: int) -> int:
    """Cells of a ring with bounds: CELLS, and more of them for very many rows, so that no cell outgrows a task."""
    return min(MOST_CELLS, max(CELLS, 1 << (rows // CELL_ROWS).bit_length()))


def shard(docs: DataFrame, shards: int = 8, law: str = "rows", virtual: int = VIRTUAL_NODES, cells: int | None = None, carry: bool = False) -> DataFrame:
    """One row per document: doc_id, size, text_crc32, law, shard, slot, grown_shard.

    law ``rows``: each shard's bound is its even share of the rows, so counts are at most one apart.
    law ``bytes``: the bound is the even share of bytes; a document goes where its first byte falls.
    law ``key``: no bound; id and shard count decide alone, and grown_shard is the place on a ring with one more.

    A null text has no bytes and the checksum of the empty text; a null id is a value like any other. Where bounds hold,
    id and text say where on the ring a row stands; rows that agree in both share a cell and take consecutive places.
    Extra columns are ignored. An empty table gives no rows. cells: None leaves it to the number of rows, but for law
    ``key``, whose ring is the same for all tables.

    carry: the documents' own columns come along, in front, whatever they are called; of two that are named alike, one
    of a document's and one of those above, the one above stays.
    """
    if law not in LAWS or shards < 1:
        raise ValueError(f"law must be one of {LAWS} and shards at least 1")
    spark = docs.sparkSession
    text = F.coalesce(F.col("row.text"), F.lit(""))
    ring = F.xxhash64(F.col("row.doc_id")) if law == "key" else F.xxhash64(F.col("row.doc_id"), digest(F.col("row.text")))
    own = F.col("row") if carry else F.struct(F.col("row.doc_id").alias("doc_id")).alias("row")
    rows = pack(docs if carry else docs.select("doc_id", "text")).select(
        own,
        F.col("row.doc_id").alias("id"),
        (F.octet_length(text).cast("long") + 1).alias("size"),
        F.crc32(F.encode(text, "utf-8")).alias("text_crc32"),
        ring.alias("pos"),
    )
    rows = rows if carry else store(rows, "ring")  # short rows are kept, whole documents are read again
    cells = cells or (CELLS if law == "key" else cells_for(docs.count()))
    rows = rows.withColumn("cell", F.pmod("pos", F.lit(cells)).cast("int"))
    order = [F.col(c).asc_nulls_first() for c in ("pos", "id", "text_crc32", "size")]
    if law == "key":
        grown, ring_now, ring_next = owners(shards + 1, virtual, cells), nodes(shards, virtual, cells), nodes(shards + 1, virtual, cells)
        places = [(c, ring_now[a][1], ring_next[b][1]) for c, (a, b) in enumerate(zip(owners(shards, virtual, cells), grown, strict=True))]
        table = spark.createDataFrame(places, "cell int, shard int, grown_shard int")
        placed = rows.join(F.broadcast(table), "cell")
    else:
        load = F.lit(1).cast("long") if law == "rows" else F.col("size")
        loads = {r[0]: r[1] for r in rows.groupBy("cell").agg(F.sum(load)).collect()}  # at most one row a cell
        even, odd = divmod(sum(loads.values()), shards)
        cuts = overflow(loads, [even + (s < odd) for s in range(shards)], virtual, cells)
        table = spark.createDataFrame(cuts, "cut int, low long, high long, shard int")
        before = F.sum(load).over(Window.partitionBy("cell").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)) - load
        placed = (
            rows.withColumn("before", before)
            .join(F.broadcast(table), (F.col("cell") == F.col("cut")) & (F.col("before") >= F.col("low")) & (F.col("before") < F.col("high")))
            .withColumn("grown_shard", F.lit(None).cast("int"))
        )
    placed = placed.withColumn("nth", F.row_number().over(Window.partitionBy("cell", "shard").orderBy(*order)))
    held = placed.groupBy("shard", "cell").count().collect() if law != "rows" else None  # at most a few rows a cell
    if law == "rows":  # loads are rows, so the cuts tell the counts
        counts = [(s, c, high - low) for c, low, high, s in cuts]
    else:
        counts = [(r[0], r[1], r[2]) for r in held]
    total: dict[tuple[int, int], int] = {}
    for s, c, n in counts:
        total[s, c] = total.get((s, c), 0) + n
    starts, at = [], {}
    for (s, c), n in sorted(total.items()):
        starts.append((s, c, at.get(s, 0)))
        at[s] = at.get(s, 0) + n
    offsets = spark.createDataFrame(starts, "shard int, cell int, start long")
    made = ("size", "text_crc32", "law", "shard", "slot", "grown_shard")
    front = [F.col(f"row.`{c.replace('`', '``')}`") for c in (docs.columns if carry else ["doc_id"]) if c not in made]
    return placed.join(F.broadcast(offsets), ["shard", "cell"]).select(
        *front, "size", "text_crc32", F.lit(law).alias("law"), "shard", (F.col("start") + F.col("nth") - 1).alias("slot"), "grown_shard"
    )
