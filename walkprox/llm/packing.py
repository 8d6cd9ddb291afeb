"""Vector bin packing of token sequences by the dot-product heuristic.

Whole blocks of ``capacity`` tokens are cut off each document first and fill a
sequence each. What is left of a document is an item with three demands: tokens,
segments (one) and loss-bearing tokens. An open sequence takes, among the items
that fit all of its remaining limits, the one whose demand has the largest dot
product with what remains; items of equal demand share a queue, so a step costs
the number of different demands, not of items. When nothing fits whole, an item is
cut to fill the sequence. Packing needs no shuffle: each task packs what it reads
and holds a bounded number of open items, each without more ids than a sequence has.
"""

from __future__ import annotations

import zlib
from collections import deque
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from walkprox.llm.common import release
from walkprox.llm.pretokens import encoder, text_slices, vocabulary_path

PIECES = "start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, loss_tokens long"


class VectorPacker:
    """Places pieces ``(item, start, length)`` into sequences under three limits at once."""

    def __init__(self, capacity: int, max_segments: int, max_loss: int):
        self.limits = (capacity, max_segments, max_loss)
        self.queues: dict[tuple[int, int], deque] = {}
        self.waiting = 0

    def add(self, item, start: int, length: int, loss: int) -> None:
        self.queues.setdefault((length, loss), deque()).append((item, start))
        self.waiting += 1

    def _demands(self) -> np.ndarray:
        return np.array(sorted(self.queues, reverse=True), np.int64).reshape(-1, 2)

    def pack(self, keep: int = 0) -> Iterator[list[tuple]]:
        """Sequences of ``(item, start, length, loss)`` until at most ``keep`` items wait."""
        capacity, segments, most_loss = self.limits
        while self.waiting > keep:
            left, room, loss_left, out = capacity, segments, most_loss, []
            demands = self._demands()
            while left and room and self.waiting:
                fits = (demands[:, 0] <= left) & (demands[:, 1] <= loss_left)
                if fits.any():
                    score = demands[:, 0] * (left / capacity**2) + room / segments**2 + demands[:, 1] * (loss_left / max(1, most_loss) ** 2)
                    length, loss = map(int, demands[int(np.argmax(np.where(fits, score, -1.0)))])
                    cut, cut_loss = length, loss
                else:
                    length, loss = map(int, demands[-1])
                    cut = min(left, length)
                    cut_loss = max(0, min(loss - (length - cut), cut)) if loss else 0
                    if cut_loss > loss_left:
                        cut -= cut_loss - loss_left
                        cut_loss = loss_left
                    if cut <= 0:
                        break
                queue = self.queues[(length, loss)]
                item, start = queue.popleft()
                self.waiting -= 1
                changed = not queue
                if changed:
                    del self.queues[(length, loss)]
                if cut < length:
                    self.add(item, start + cut, length - cut, loss - cut_loss)
                    changed = True
                out.append((item, start, cut, cut_loss))
                left, room, loss_left = left - cut, room - 1, loss_left - cut_loss
                if changed:
                    demands = self._demands()
            yield out


def binary_parts(pieces: list[tuple]) -> Iterator[list[tuple]]:
    """The pieces of one short sequence cut into sequences whose lengths are powers of two, which need no padding."""
    rest = sum(p[2] for p in pieces)
    queue = deque(pieces)
    while rest:
        size, part = 1 << (rest.bit_length() - 1), []
        rest -= size
        while size:
            item, start, length, loss = queue.popleft()
            take = min(size, length)
            part.append((item, start, take, min(loss, take)))
            if take < length:
                queue.appendleft((item, start + take, length - take, max(0, loss - take)))
            size -= take
        yield part


def pack_documents(docs: DataFrame, vocabulary: str = "byte_bpe_50k.json", *, id_col: str = "doc_id", text_col: str = "text", loss_col: str | None = None, end_id: int = 0, capacity: int = 1024, max_segments: int = 64, max_loss: int = 1024, open_items: int = 4096, carry: tuple[str, ...] = ()) -> DataFrame:
    """One row per piece: key, ``start``, ``length``, ``ids_crc32``, ``doc_tokens``, ``sequence_id``, ``offset``, ``loss_tokens``.

    A document's ids are those of its text and ``end_id``. ``loss_col`` names a boolean
    column: false where a row's tokens bear no loss (a prompt); without it all do. A
    null text is empty and yields the end id alone; repeated rows are packed each;
    an empty table gives no row. ``carry`` names columns to repeat on each piece. A worker
    holds the ids of one long document at a time, four bytes each, beside a bounded number of tails.
    ``sequence_id`` holds the number of the task's partition in its upper half, so a
    task that is run again gives the same numbers.
    """
    path = vocabulary_path(vocabulary)
    kept = [id_col, *carry]
    slim = docs.select(*[F.col(c).alias(f"k{i}") for i, c in enumerate(kept)], F.col(text_col).alias("text"), (F.coalesce(F.col(loss_col).cast("boolean"), F.lit(True)) if loss_col else F.lit(True)).alias("bears"))
    kinds = ", ".join(f"k{i} {slim.schema[f'k{i}'].dataType.simpleString()}" for i in range(len(kept)))
    types = [slim.schema[f"k{i}"].dataType for i in range(len(kept))]

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark.sql.pandas.types import to_arrow_type

        enc, packer = encoder(path), VectorPacker(capacity, max_segments, max_loss)
        context = TaskContext.get()
        base, made, rows = (context.partitionId() if context else 0) << 32, 0, []

        def put(sequence: list[tuple]) -> None:
            nonlocal made
            at = 0
            for (keys, ids, cut, whole), start, length, loss in sequence:
                rows.append((*keys, start, length, zlib.crc32(ids[start - cut : start - cut + length].tobytes()), whole, base + made, at, loss))
                at += length
            made += 1

        def flush() -> pa.RecordBatch:
            columns = list(zip(*rows, strict=True)) if rows else [[] for _ in range(len(kept) + 7)]
            rows.clear()
            return pa.RecordBatch.from_arrays([pa.array(c, to_arrow_type(t)) for c, t in zip(columns, types, strict=False)] + [pa.array(c, pa.int64()) for c in columns[len(kept) :]], names=[f"k{i}" for i in range(len(kept))] + [x.split()[0] for x in PIECES.split(", ")])

        for batch in batches:
            bears = batch.column(len(kept) + 1).to_pylist()
            keys = list(zip(*(batch.column(i).to_pylist() for i in range(len(kept))), strict=True))
            for at, texts in text_slices(batch.column(len(kept))):
                for i, ids in enumerate(enc.encode(texts), at):
                    ids = np.append(ids, np.uint32(end_id)).astype("<u4")
                    block = min(capacity, max_loss) if bears[i] else capacity
                    whole = len(ids) // block * block
                    for start in range(0, whole, block):
                        put([((keys[i], ids, 0, len(ids)), start, block, block * bears[i])])
                    if whole < len(ids):
                        # what waits holds the ids behind the last whole block only
                        packer.add((keys[i], ids[whole:].copy(), whole, len(ids)), whole, len(ids) - whole, (len(ids) - whole) * bears[i])
                if packer.waiting > 2 * open_items:
                    for sequence in packer.pack(keep=open_items):
                        put(sequence)
                if len(rows) > 20_000:
                    yield flush()
        for sequence in packer.pack():
            for part in [sequence] if sum(p[2] for p in sequence) == capacity else binary_parts(sequence):
                put(part)
        yield flush()
        release()

    out = slim.mapInArrow(pack, f"{kinds}, {PIECES}")
    return out.select(*[F.col(f"k{i}").alias(c) for i, c in enumerate(kept)], *[x.split()[0] for x in PIECES.split(", ")])
