"""Best-fit packing with Martello-Toth dominance reduction.

Documents become token ids, then the end id; only those over the capacity are cut. The packing itself depends on lengths
alone, and there are at most ``capacity`` of them, so it is planned on the histogram of lengths: sets that provably dominate
every alternative are fixed first, in bulk, and the rest goes best-fit by decreasing length. The plan lists, for
each length, which ranks go to which sequences and offsets; its size is bounded by the capacity, not by the documents.
Pieces are ranked within their length in chunks, as many as the length has pieces for, so a length that a third of all pieces share is
many small windows.
"""

from __future__ import annotations

import zlib
from collections import Counter, defaultdict
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lakegram.llm.common import cut, documents
from lakegram.llm.tokens import ChunkTokens, default_path, require_rule

CAPACITY = 2048

#: (runs of (length, copies), number of sequences)
Group = tuple[tuple[tuple[int, int], ...], int]


# ---- planning on the histogram


def _lengths(counts: np.ndarray, upto: int) -> list[int]:
    return (np.flatnonzero(counts[: upto + 1])[::-1]).tolist() if upto > 0 else []


def _smallest(counts: np.ndarray, k: int) -> list[int]:
    out: list[int] = []
    for s in np.flatnonzero(counts):
        out += [int(s)] * int(min(counts[s], k - len(out)))
        if len(out) >= k:
            break
    return out


def dominance_reduce(counts: np.ndarray, capacity: int) -> tuple[list[Group], np.ndarray]:
    """Fix sets of up to three items that dominate every set with one of them; return the sets and what is left.

    For an item x and room R = capacity - x: if nothing fits, x is alone; if one item k is all that can be added, or k
    fills R exactly, {x, k} with the largest fitting k dominates, since whatever else could join x has a
    sum of at most k and can take k's place elsewhere; if at most two can be added and the pair (a, b) bounds every
    other feasible pair and single item by item, {x, a, b} dominates. All lengths are tried from the largest down; one whose rules
    fail is skipped. As fixing items changes what fits the others, passes go on until one fixes nothing.
    """
    counts = counts.copy()
    fixed: list[Group] = []
    changed = True
    while changed:
        changed = False
        for length in np.flatnonzero(counts)[::-1].tolist():
            while counts[length]:
                group = _dominant_set(counts, length, capacity)
                if group is None:
                    break
                fixed.append(group)
                for x, c in group[0]:
                    counts[x] -= c * group[1]
                changed = True
    return fixed, counts


def _dominant_set(counts: np.ndarray, length: int, capacity: int) -> Group | None:
    """The set that dominates all others with an item of ``length``, as often as it can be fixed, if a rule holds."""
    room = capacity - length
    others = counts.copy()
    others[length] -= 1
    fit = _lengths(others, room)
    if not fit:
        return ((length, 1),), int(counts[length]) if 2 * length > capacity else 1
    k = fit[0]
    low = _smallest(others, 3)
    if k == room or len(low) < 2 or low[0] + low[1] > room:
        extra = (k,)
    elif len(low) < 3 or sum(low) > room:
        extra = _dominant_pair(others, room, k)
    else:
        extra = None
    if extra is None:
        return None
    items = Counter((length, *extra))
    return tuple(sorted(items.items(), reverse=True)), int(min(counts[x] // c for x, c in items.items()))


def _dominant_pair(others: np.ndarray, room: int, a: int) -> tuple[int, int] | None:
    """The feasible pair a >= b whose a is the largest fitting item and whose b bounds all seconds, if there is one."""
    rest = others.copy()
    rest[a] -= 1
    seconds = _lengths(rest, room - a)
    if not seconds:
        return None
    b = seconds[0]
    # every other feasible pair (p, q), p >= q, must have p <= a (true: a is the largest) and q <= b
    largest = np.maximum.accumulate(np.where(others > 0, np.arange(len(others)), 0))
    q = np.flatnonzero(others[: room + 1])
    q = q[q > b]
    p = largest[room - q]
    return None if ((p > q) | ((p == q) & (others[q] > 1))).any() else (a, b)


def best_fit(counts: np.ndarray, capacity: int) -> list[Group]:
    """Best fit by decreasing length, all equal items and equal sequences at once."""
    room: dict[int, list[tuple[tuple[tuple[int, int], ...], int]]] = defaultdict(list)
    free = np.zeros(capacity + 1, bool)

    def add(left: int, runs, n: int) -> None:
        if n:
            room[left].append((runs, n))
            free[left] = True

    for length in np.flatnonzero(counts)[::-1].tolist():
        todo = int(counts[length])
        while todo:
            at = np.flatnonzero(free[length:])
            left = int(at[0]) + length if len(at) else capacity
            if len(at):
                runs, n = room[left].pop()
                free[left] = bool(room[left])
            else:
                runs, n = (), todo
            t = left // length
            whole = min(n, todo // t)
            add(left - t * length, (*runs, (length, t)), whole)
            todo -= whole * t
            rest = 0
            if whole < n and todo:
                rest, part = 1, min(t, todo)
                add(left - part * length, (*runs, (length, part)), 1)
                todo -= part
            if runs:
                add(left, runs, n - whole - rest)
    return [g for groups in room.values() for g in groups]


def plan(counts: dict[int, int], capacity: int = CAPACITY) -> pd.DataFrame:
    """Histogram -> one row per run: length, lo, hi (ranks), seq, copies, offset. Rank r is at
    sequence seq + (r - lo) // copies, offset + length * ((r - lo) % copies)."""
    hist = np.zeros(capacity + 1, np.int64)
    for length, n in counts.items():
        hist[length] = n
    fixed, left = dominance_reduce(hist, capacity)
    rows, used, seq = [], defaultdict(int), 0
    for runs, n in fixed + best_fit(left, capacity):
        offset = 0
        for length, copies in runs:
            lo = used[length]
            used[length] = hi = lo + n * copies
            rows.append((length, lo, hi, seq, copies, offset))
            offset += length * copies
        seq += n
    return pd.DataFrame(rows, columns=["length", "lo", "hi", "seq", "copies", "offset"]).astype("int64")


# ---- pieces and their places


def pieces(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", path: str | None = None, capacity: int = CAPACITY, end_id: int = 0) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 of every document's ids and end id, cut only where over the capacity."""
    path = path or default_path()
    require_rule(path)
    d = documents(docs, id_col, text_col)
    end = np.asarray([end_id], "<u4").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tok = ChunkTokens(path, frozenset(), ids=True)
        for b in batches:
            row, piece, start, length, crc = [], [], [], [], []
            for i, chunks in enumerate(tok.batch(b.column(1).cast(pa.large_binary()).to_pylist())):
                ids = b"".join(chunks) + end
                for p, at in enumerate(range(0, len(ids), 4 * capacity)):
                    part = ids[at : at + 4 * capacity]
                    row.append(i)
                    piece.append(p)
                    start.append(at // 4)
                    length.append(len(part) // 4)
                    crc.append(zlib.crc32(part))
            cols = [b.column(0).take(pa.array(row, pa.int64())), pa.array(piece, pa.int32()), *(pa.array(x, pa.int64()) for x in (start, length, crc))]
            yield pa.RecordBatch.from_arrays(cols, ["doc_id", "piece", "start", "length", "ids_crc32"])

    return d.mapInArrow(run, f"doc_id {d.schema['doc_id'].dataType.simpleString()}, piece int, start long, length long, ids_crc32 long")


def pack(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", path: str | None = None, capacity: int = CAPACITY,
         end_id: int = 0, chunk_rows: int = 2000) -> DataFrame:
    """pieces() with sequence_id and offset: every piece once, gapless from 0 in its sequence.

    Null and empty texts are the end id alone. Repeated rows are packed once each. An empty table gives an empty
    result. The length histogram (at most ``capacity`` rows) and the plan made of it are all that the driver holds.
    """
    # the written number parts rows that are equal in all else, and stays the same when a task runs again
    p = cut(pieces(docs, id_col, text_col, path, capacity, end_id).withColumn("row", F.monotonically_increasing_id()), "pack-pieces")
    hist = {r["length"]: r["count"] for r in p.groupBy("length").count().collect()}
    table = plan(hist, capacity)
    by_length = {int(k): g.sort_values("lo")[["lo", "hi", "seq", "copies", "offset"]].to_numpy() for k, g in table.groupby("length")}
    sizes = p.sparkSession.createDataFrame([(int(k), -(-int(n) // chunk_rows)) for k, n in hist.items()], "c_length long, chunks long")
    chunked = p.join(F.broadcast(sizes), F.col("length") == F.col("c_length")).withColumn("chunk", F.pmod(F.xxhash64("row"), F.col("chunks")))  # at most ``capacity`` rows
    before = Window.partitionBy("length").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)  # one row per chunk
    base = chunked.groupBy("length", "chunk").count().withColumn("base", F.coalesce(F.sum("count").over(before), F.lit(0))).drop("count")
    base = base.withColumnRenamed("length", "b_length").withColumnRenamed("chunk", "b_chunk")
    inside = Window.partitionBy("length", "chunk").orderBy("row")
    ranked = (
        chunked.withColumn("rank", F.row_number().over(inside) - 1)
        .join(base, (F.col("length") == F.col("b_length")) & (F.col("chunk") == F.col("b_chunk")))
        .select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("rank") + F.col("base")).alias("rank"))
    )

    def place(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            seq, off = np.zeros(len(b), np.int64), np.zeros(len(b), np.int64)
            length, rank = b["length"].to_numpy(), b["rank"].to_numpy()
            for one in np.unique(length):
                rows = np.flatnonzero(length == one)
                t = by_length[int(one)]
                r = t[np.searchsorted(t[:, 0], rank[rows], side="right") - 1]
                step = rank[rows] - r[:, 0]
                seq[rows] = r[:, 2] + step // r[:, 3]
                off[rows] = r[:, 4] + one * (step % r[:, 3])
            yield b.drop(columns="rank").assign(sequence_id=seq, offset=off)

    kind = ranked.schema["doc_id"].dataType.simpleString()
    return ranked.mapInPandas(place, f"doc_id {kind}, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
