"""Cost-balanced packing of token sequences.

A task gathers documents into blocks. Within a block pieces are taken in descending length
and each goes to the sequence of lowest estimated cost (linear plus quadratic attention
cost) that still has room; what fits nowhere whole is cut over the sequences with most
room. As many sequences are opened as the block's tokens need, so only the last few
tokens of a task could be padded, and those go to sequences whose lengths are powers of
two, which need none.
"""

from __future__ import annotations

import heapq
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .bpe import ids_of
from .support import batch_of, give_back, slices

CAPACITY = 4096
#: Id that ends each document.
END = 2
#: Tokens per block; a block is packed in memory.
BLOCK_TOKENS = 1 << 20
#: Cost of a piece of n tokens is n + QUADRATIC * n * n.
QUADRATIC = 1 / 4096


def room_plan(tokens: int, capacity: int = CAPACITY) -> list[int]:
    """Lengths of the sequences that hold exactly ``tokens``: full ones, then falling powers of two."""
    full, rest = divmod(tokens, capacity)
    return [capacity] * full + [1 << b for b in range(rest.bit_length() - 1, -1, -1) if rest >> b & 1]


def assign(lengths: list[int], rooms: list[int], quadratic: float = QUADRATIC) -> list[tuple[int, int, int, int, int]]:
    """Pieces ``(document, start, length, sequence, offset)`` that fill ``rooms`` with the documents.

    Documents longer than the largest room give up whole rooms first. The sum of rooms must
    be at least the sum of lengths.
    """
    left, used, pieces = list(rooms), [0] * len(rooms), []
    cap = max(rooms, default=0)
    whole = iter([s for s, r in enumerate(rooms) if r == cap])
    starts = [0] * len(lengths)

    def put(doc: int, n: int, seq: int) -> None:
        pieces.append((doc, starts[doc], n, seq, used[seq]))
        starts[doc] += n
        used[seq] += n
        left[seq] -= n

    for doc, n in enumerate(lengths):
        while n - starts[doc] >= cap > 0:
            seq = next(whole, None)
            if seq is None:
                break
            put(doc, cap, seq)
    order = sorted((d for d, n in enumerate(lengths) if n > starts[d]), key=lambda d: (starts[d] - lengths[d], d))
    cost = np.where(np.array(used) == np.array(rooms), np.inf, 0.0)
    room = np.array(left, np.int64)
    pending = []
    for doc in order:
        n = lengths[doc] - starts[doc]
        seq = int(np.argmin(np.where(room >= n, cost, np.inf)))
        if room[seq] < n:
            pending.append(doc)
            continue
        put(doc, n, seq)
        room[seq] -= n
        cost[seq] = cost[seq] + n + quadratic * n * n if room[seq] else np.inf
    gaps = [(-r, s) for s, r in enumerate(room.tolist()) if r]
    heapq.heapify(gaps)
    for doc in pending:
        while (n := lengths[doc] - starts[doc]) > 0:
            r, seq = heapq.heappop(gaps)
            put(doc, min(n, -r), seq)
            if -r > n:
                heapq.heappush(gaps, (r + n, seq))
    return pieces


_PIECE = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("doc_tokens", pa.int64()), ("sequence_id", pa.int64()), ("offset", pa.int64())])
_DDL = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def pack(docs: DataFrame, path: str, capacity: int = CAPACITY, with_ids: bool = False) -> DataFrame:
    """One row per piece; null and empty texts give one piece that holds the end id alone.

    Sequence ids are unique over the table: the number of the task's partition, then a
    count within it. ``with_ids`` adds the piece's ids as an array. No row is shuffled.
    """
    ddl = _DDL + (", ids array<int>" if with_ids else "")
    schema = _PIECE.append(pa.field("ids", pa.list_(pa.int32()))) if with_ids else _PIECE

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        table = ids_of(path)
        base = TaskContext.get().partitionId() << 36
        ids: list[int | None] = []
        held: list[bytes] = []
        state = {"tokens": 0, "next": 0}

        def flush() -> Iterator[pa.RecordBatch]:
            lengths = [len(x) // 4 for x in held]
            rooms = room_plan(sum(lengths), capacity)
            pieces = assign(lengths, rooms)
            cut = [held[d][4 * s : 4 * (s + n)] for d, s, n, _, _ in pieces]
            cols = {
                "doc_id": [ids[p[0]] for p in pieces], "start": [p[1] for p in pieces], "length": [p[2] for p in pieces], "ids_crc32": [zlib.crc32(c) for c in cut],
                "doc_tokens": [lengths[p[0]] for p in pieces], "sequence_id": [base + state["next"] + p[3] for p in pieces], "offset": [p[4] for p in pieces],
            }
            if with_ids:
                cols["ids"] = [np.frombuffer(c, "<u4").astype(np.int32) for c in cut]
            state["next"] += len(rooms)
            state["tokens"] = 0
            ids.clear()
            held.clear()
            yield batch_of(cols, schema)

        for batch in batches:
            for part in slices(batch, "text", 2_000_000):
                tokens, size = table.ids(part.column("text"))
                raw = np.insert(tokens, np.cumsum(size), END).astype("<u4").tobytes()
                stop = np.cumsum(4 * (size + 1))
                for doc_id, a, b in zip(part.column("doc_id").to_pylist(), (stop - 4 * (size + 1)).tolist(), stop.tolist(), strict=True):
                    ids.append(doc_id)
                    held.append(raw[a:b])
                    state["tokens"] += len(held[-1]) // 4
                    if state["tokens"] >= BLOCK_TOKENS:
                        yield from flush()
        table.forget()
        give_back()
        if held:
            yield from flush()

    return docs.select("doc_id", "text").mapInArrow(run, ddl)
