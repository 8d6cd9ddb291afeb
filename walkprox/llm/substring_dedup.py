"""Exact removal of repeated byte strings by prefix doubling over chosen positions.

Names double: those of 8 bytes are the bytes, and a name of twice the length is made
from the pair of names at a position and at the offset behind it (a 64-bit hash of the
pair, so that all tasks agree on it without a look-up). All positions at 8 bytes each
would pass any bearable disk, so only positions chosen by content take part: every
string of ``length`` bytes holds one, that of the smallest name of 32 bytes in it, which
leaves about one byte in thirty-five.

First round: Spark sorts the chosen positions by the pair of the name of 32 bytes and
the name of the whole block, that is of all strings that chose this position. A name
that is alone leaves; of equal blocks all but the first are repeats. Second round, where
one name of 32 stands in different blocks: their strings, doubled to the full length,
sorted inside the name. A name with very many blocks, or one that the sort has cut between
tasks, is settled in rounds instead: each block is cut into lots of neighbouring strings, and
a lot is sorted by what all its strings share and by all that it covers, as a block was before. Equal
lots are repeats but for the first, a lot that shares nothing is done, and only lots of
which some strings repeat and others do not are cut finer, at last into single strings.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from walkprox.llm.common import stored
from walkprox.llm.shingles import mix

GRAM = 32
#: A table of spans is broadcast to the documents below this size; a larger one is joined by shuffle.
MOST_BROADCAST_BYTES = 4 << 20
#: Bytes that a span takes in a row, with room to spare.
SPAN_BYTES = 64
#: Texts are read in pieces of about so many bytes.
PIECE = 1 << 18
_SALT = np.uint64(0xA0761D6478BD642F)


def pair_names(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Names of pairs of names."""
    return mix(a ^ mix(b ^ _SALT))


def gram_names(data: np.ndarray) -> np.ndarray:
    """Name of the 32 bytes from each position on."""
    if len(data) < GRAM:
        return np.zeros(0, np.uint64)
    name, size = np.ndarray(len(data) - 7, "<u8", data, strides=(1,)), 8
    while size < GRAM:
        name, size = pair_names(name[:-size], name[size:]), 2 * size
    return name


def string_names(grams: np.ndarray, at: np.ndarray, length: int) -> np.ndarray:
    """Names of the ``length`` bytes at some positions, doubled from those of 32; two halves overlap where they must."""
    if length == GRAM:
        return grams[at]
    half = GRAM
    while 2 * half < length:
        half *= 2
    return pair_names(string_names(grams, at, half), string_names(grams, at + length - half, half))


def chosen_positions(grams: np.ndarray, valid: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Chosen position of each run of strings, and the run's first and last start; ``valid`` marks starts inside one document."""
    n = len(valid) - length + 1
    width = length - GRAM + 1
    keyed = (grams & np.uint64(0xFFFFFFFF00000000)) | np.arange(len(grams), dtype=np.uint64)
    span = 1
    while span * 2 <= width:
        keyed = np.minimum(keyed[:-span], keyed[span:])
        span *= 2
    if span < width:
        keyed = np.minimum(keyed[:n], keyed[width - span : width - span + n])
    chosen = (keyed[:n] & np.uint64(0xFFFFFFFF)).astype(np.int64)
    chosen[~valid[:n]] = -1
    edge = np.flatnonzero(np.diff(chosen, prepend=-2))
    last = np.append(edge[1:], n) - 1
    real = chosen[edge] >= 0
    return chosen[edge][real], edge[real], last[real]


def pieces(texts: Iterator[bytes], length: int, most: int) -> Iterator[tuple[np.ndarray, np.ndarray, list[bytes]]]:
    """Texts by lots of about ``most`` bytes: row and place of each. A longer text comes in pieces, each with the strings that start in its own part."""
    rows, places, held, size = [], [], [], 0
    for row, text in enumerate(texts):
        for at in range(0, max(1, len(text) - length + 1), most):
            part = text[at : at + most + length - 1] if len(text) > most else text
            rows.append(row)
            places.append(at)
            held.append(part)
            size += len(part)
            if size >= most:
                yield np.array(rows), np.array(places), held
                rows, places, held, size = [], [], [], 0
    if held:
        yield np.array(rows), np.array(places), held


def _blocks(docs: DataFrame, length: int) -> DataFrame:
    """``k, o, lo, hi, gram, block`` for every chosen position of every document. A run that two pieces of a text share is two blocks."""
    most = PIECE

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            k, o = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            for rows, places, texts in pieces((t.as_py() or b"" for t in batch.column(2).cast(pa.binary())), length, most):
                data = np.frombuffer(b"".join(texts), np.uint8)
                sizes = np.fromiter(map(len, texts), np.int64, len(texts))
                starts = np.cumsum(sizes) - sizes
                marks, long = np.zeros(len(data) + 1, np.int8), sizes >= length
                if not long.any():
                    continue
                np.add.at(marks, starts[long], 1)
                np.add.at(marks, (starts + sizes - length + 1)[long], -1)
                grams = gram_names(data)
                at, lo, hi = chosen_positions(grams, np.cumsum(marks[:-1]) > 0, length)
                own = np.searchsorted(starts, lo, side="right") - 1
                block = pair_names(string_names(grams, lo, length), string_names(grams, hi, length) + (hi - lo).astype(np.uint64))
                base, row = starts[own] - places[own], rows[own]
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in (k[row], o[row], (lo - base).astype(np.int32), (hi - base).astype(np.int32), grams[at].view(np.int64), block.view(np.int64))], names=["k", "o", "lo", "hi", "gram", "block"])

    return docs.mapInArrow(find, "k long, o long, lo int, hi int, gram long, block long")


class Marker:
    """Reads one task's rows in order of gram, block and place, and gives those that repeat or must be looked into, with the columns named by ``more``."""

    def __init__(self, most_in_group: int, more: tuple[str, ...] = ()):
        self.most, self.more = most_in_group, more
        self.held: list[np.ndarray] | None = None
        self.border, self.wide = True, False

    def _out(self, rows: list[np.ndarray], closed: bool, border: bool) -> pa.RecordBatch:
        """Rows of whole grams; ``held`` keeps the last one's block, for the rows of a gram that goes on."""
        k, o, lo, hi, gram, block, *more = rows
        n = len(gram)
        new = np.ones(n, bool)
        new[1:] = gram[1:] != gram[:-1]
        late = np.zeros(n, bool)
        late[1:] = ~new[1:] & (block[1:] == block[:-1])
        if self.wide:
            late[0] = block[0] == self.last
        group = np.cumsum(new) - 1
        first = np.flatnonzero(new)
        size = np.diff(np.append(first, n))
        mixed = np.zeros(len(first), bool)
        mixed[group[np.flatnonzero(~new & ~late)]] = True
        many = size > self.most
        # a gram that may go on in another task, or in another lot of rows, is settled by string
        many[0] |= self.wide or border
        many[-1] |= not closed
        mixed |= many
        kept = late | mixed[group]
        self.last = block[-1]
        return pa.RecordBatch.from_arrays([pa.array(x[kept], pa.binary() if x.dtype == object else None) for x in (k, o, lo, hi, gram, late, many[group], *more)], names=["k", "o", "lo", "hi", "gram", "late", "many", *self.more])

    def read(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            rows = [batch.column(i).to_numpy(zero_copy_only=i < 6) for i in range(6 + len(self.more))]
            if self.held is not None:
                rows = [np.concatenate(x) for x in zip(self.held, rows, strict=True)]
            gram = rows[4]
            cut = int(np.searchsorted(gram, gram[-1]))
            if self.wide and gram[0] != self.gram:
                self.wide = False
            if cut:
                yield self._out([x[:cut] for x in rows], True, self.border)
                self.border = self.wide = False
            self.held = [x[cut:] for x in rows]
            if len(gram) - cut > self.most:
                yield self._out(self.held, False, self.border)
                self.wide, self.gram, self.held = True, gram[-1], None
        if self.held is not None:
            if self.wide and self.held[4][0] != self.gram:
                self.wide = False
            yield self._out(self.held, False, self.border)


def _ranked(docs: DataFrame, length: int, most_in_group: int) -> DataFrame:
    """``k, o, lo, hi, gram, late, many``: blocks that an earlier equal one precedes, and those of grams that stand in several blocks."""
    order = ["gram", "block", "k", "o", "lo"]
    # a range sort deals even one gram's rows to many tasks
    dealt = _blocks(docs, length).repartitionByRange(*order).sortWithinPartitions(*order)
    return dealt.select("k", "o", "lo", "hi", "gram", "block").mapInArrow(lambda batches: Marker(most_in_group).read(batches), "k long, o long, lo int, hi int, gram long, late boolean, many boolean")


def _with_lists(docs: DataFrame, spans: DataFrame, how: str) -> DataFrame:
    """Documents (as compressed bytes, with their size) and the span list of each; the lists are broadcast when they are proven small."""
    size = spans.agg(F.sum(F.size("spans")).alias("n"), F.count("*").alias("m")).first()
    if SPAN_BYTES * ((size["n"] or 0) + size["m"]) <= MOST_BROADCAST_BYTES:
        return docs.join(F.broadcast(spans), ["k", "o"], how).select("k", "o", F.col("text").cast("binary").alias("data"), F.lit(-1).cast("long").alias("size"), "spans")

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = pa.Codec("zstd")
        for batch in batches:
            texts = [t.as_py() or b"" for t in batch.column(2).cast(pa.binary())]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([codec.compress(t, asbytes=True) for t in texts], pa.binary()), pa.array(list(map(len, texts)), pa.int64())], names=["k", "o", "data", "size"])

    return docs.mapInArrow(pack, "k long, o long, data binary, size long").join(spans, ["k", "o"], how).select("k", "o", "data", "size", "spans")


def plain_bytes(batch: pa.RecordBatch) -> Iterator[bytes]:
    codec = pa.Codec("zstd")
    for data, size in zip(batch.column(2), batch.column(3).to_pylist(), strict=True):
        yield data.as_py() if size < 0 else codec.decompress(data.as_py(), size, asbytes=True) if size else b""


def _contexts(docs: DataFrame, lists: DataFrame, length: int) -> DataFrame:
    """``gram, many, k, o, lo, bytes``: the listed blocks with all bytes of their strings."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            k, o, rows = batch.column(0).to_pylist(), batch.column(1).to_pylist(), []
            for i, (data, spans) in enumerate(zip(plain_bytes(batch), batch.column(4), strict=True)):
                held = spans.values
                rows += [(g, m, k[i], o[i], lo, data[lo : hi + length]) for lo, hi, g, m in zip(*(held.field(f).to_pylist() for f in range(4)), strict=True)]
            columns = list(zip(*rows, strict=True)) if rows else [[]] * 6
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.bool_(), pa.int64(), pa.int64(), pa.int32(), pa.binary()), strict=True)], names=["gram", "many", "k", "o", "lo", "bytes"])

    return _with_lists(docs, lists, "inner").mapInArrow(cut, "gram long, many boolean, k long, o long, lo int, bytes binary")


def block_strings(blocks: list[bytes], length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row, offset and name of every string of some blocks."""
    data = np.frombuffer(b"".join(blocks), np.uint8)
    sizes = np.fromiter(map(len, blocks), np.int64, len(blocks))
    n = sizes - length + 1
    row = np.repeat(np.arange(len(sizes)), n)
    offset = np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)
    return row, offset, string_names(gram_names(data), (np.cumsum(sizes) - sizes)[row] + offset, length)


def later_strings(gram: np.ndarray, blocks: list[bytes], length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of blocks in order of gram and place: rows and offsets (first, last) of runs of strings that an earlier row of the gram has too."""
    row, offset, name = block_strings(blocks, length)
    order = np.lexsort((name, gram[row]))
    same = np.zeros(len(order), bool)
    x, y = order[1:], order[:-1]
    same[1:] = (name[x] == name[y]) & (gram[row[x]] == gram[row[y]])
    late = np.sort(order[same])
    if not len(late):
        return late, late, late
    new = np.ones(len(late), bool)
    new[1:] = (late[1:] != late[:-1] + 1) | (row[late[1:]] != row[late[:-1]])
    ends = np.append(np.flatnonzero(new)[1:], len(late)) - 1
    return row[late[new]], offset[late[new]], offset[late[ends]]


def _late_runs(contexts: DataFrame, length: int, at_once: int = 2_000) -> DataFrame:
    """``k, o, lo, hi``: runs of strings that are not the first of their name, judged gram by gram."""

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []

        def done(table: pa.Table) -> pa.RecordBatch:
            gram, k, o, lo = (table.column(i).to_numpy() for i in range(4))
            row, first, last = later_strings(gram, table.column(4).to_pylist(), length)
            return pa.RecordBatch.from_arrays([pa.array(x) for x in (k[row], o[row], (lo[row] + first).astype(np.int32), (lo[row] + last).astype(np.int32))], names=["k", "o", "lo", "hi"])

        for whole in batches:
            for at in range(0, whole.num_rows, at_once):
                held.append(whole.slice(at, at_once))
                if sum(b.num_rows for b in held) >= at_once:
                    table = pa.Table.from_batches(held)
                    gram = table.column(0).to_numpy()
                    end = int(np.flatnonzero(gram == gram[-1])[0])
                    if end:
                        yield done(table.slice(0, end))
                    held = table.slice(end).to_batches()
        if held:
            yield done(pa.Table.from_batches(held))

    return contexts.repartition("gram").sortWithinPartitions("gram", "k", "o", "lo").select("gram", "k", "o", "lo", "bytes").mapInArrow(judge, "k long, o long, lo int, hi int")


def lot_widths(length: int) -> list[int]:
    """Numbers of places that the lots of a block take, round by round down to one."""
    widths = [1]
    while 4 * widths[-1] < length - GRAM + 1:
        widths.append(4 * widths[-1])
    return widths[::-1]


def cut_lots(gram: np.ndarray, lead: np.ndarray, blocks: list[bytes], length: int, width: int) -> tuple[np.ndarray, ...]:
    """Blocks, or lots of them, cut into lots of ``width`` places: row, first and last offset, lead, and names of what its strings share and of all it covers.

    ``lead`` is how far behind a block's first string its chosen position lies, negative where it must be looked for. Equal strings have equal leads,
    so lots are laid out by them and only strings of one lot can be equal. All strings of a lot hold the bytes between
    those that would come last and first if none were missing.
    """
    data = np.frombuffer(b"".join(blocks), np.uint8)
    sizes = np.fromiter(map(len, blocks), np.int64, len(blocks))
    starts, grams = np.cumsum(sizes) - sizes, gram_names(data)
    if (lead < 0).any():
        # the first place with the name is the chosen one
        own = np.repeat(np.arange(len(sizes)), sizes)[: len(grams)]
        at = np.flatnonzero(grams == gram[own])
        row, first = np.unique(own[at], return_index=True)
        lead = lead.copy()
        lead[row] = np.where(lead[row] < 0, at[first] - starts[row], lead[row])
    top, low = lead // width, (lead - (sizes - length)) // width
    n = top - low + 1
    row = np.repeat(np.arange(len(sizes)), n)
    lot = top[row] - (np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n))
    first, last = np.maximum(lead[row] - (lot + 1) * width + 1, 0), np.minimum(lead[row] - lot * width, (sizes - length)[row])
    base = starts[row]
    core = string_names(grams, base + lead[row] - lot * width, length - width + 1)
    whole = pair_names(string_names(grams, base + first, length), string_names(grams, base + last, length) + (last - first).astype(np.uint64))
    return row, first, last, lead[row] - first, pair_names(core, gram[row] + lot.astype(np.uint64)), whole


def _late_lots(contexts: DataFrame, length: int, most_in_group: int, at_once: int = 2_000) -> DataFrame:
    """``k, o, lo, hi``: runs of strings that are not the first of their name, for grams of very many blocks, settled by lots that get finer."""
    left, late = contexts.select("gram", "k", "o", "lo", F.lit(-1).alias("lead"), "bytes"), []
    order = ["gram", "block", "k", "o", "lo"]

    def cutter(width: int):
        def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for whole in batches:
                for at in range(0, whole.num_rows, at_once):
                    batch = whole.slice(at, at_once)
                    gram, k, o, lo, lead = (batch.column(i).to_numpy() for i in range(5))
                    texts = batch.column(5).to_pylist()
                    row, first, last, leads, core, block = cut_lots(gram.view(np.uint64), lead.astype(np.int64), texts, length, width)
                    parts = [texts[r][a : b + length] for r, a, b in zip(row.tolist(), first.tolist(), last.tolist(), strict=True)]
                    arrays = [k[row], o[row], (lo[row] + first).astype(np.int32), (lo[row] + last).astype(np.int32), core.view(np.int64), block.view(np.int64), leads.astype(np.int32)]
                    yield pa.RecordBatch.from_arrays([*map(pa.array, arrays), pa.array(parts, pa.binary())], names=["k", "o", "lo", "hi", "gram", "block", "lead", "bytes"])

        return cut

    for width in lot_widths(length):
        lots = left.mapInArrow(cutter(width), "k long, o long, lo int, hi int, gram long, block long, lead int, bytes binary").repartitionByRange(*order).sortWithinPartitions(*order)
        marked = lots.mapInArrow(lambda batches: Marker(most_in_group, ("lead", "bytes")).read(batches), "k long, o long, lo int, hi int, gram long, late boolean, many boolean, lead int, bytes binary")
        marked = stored(marked.select("k", "o", "lo", "hi", "gram", "late", "lead", F.when(~F.col("late"), F.col("bytes")).alias("bytes")), "repeats-lots")
        late.append(marked.where("late").select("k", "o", "lo", "hi"))
        left = marked.where("not late").select("gram", "k", "o", "lo", "lead", "bytes")
    # of single strings only those next to a cut between tasks are left; names that go on behind one
    place = F.struct("k", "o", "lo")
    first = left.groupBy("gram").agg(F.min(place).alias("first"), F.count("*").alias("n")).where("n > 1").drop("n")
    late.append(left.join(first, "gram").where(place != F.col("first")).select("k", "o", "lo", F.col("lo").alias("hi")))
    return reduce(DataFrame.union, late)


def _cut(docs: DataFrame, lists: DataFrame, length: int, with_kept: bool) -> DataFrame:
    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for data, spans in zip(plain_bytes(batch), batch.column(4), strict=True):
                if spans.is_valid and len(spans.values):
                    lo, hi = spans.values.field(0).to_numpy(), spans.values.field(1).to_numpy()
                    order = np.argsort(lo, kind="stable")
                    lo, end = lo[order], np.maximum.accumulate(hi[order] + length)
                    new = np.ones(len(lo), bool)
                    new[1:] = lo[1:] > end[:-1]
                    a, b = lo[new], np.append(end[:-1][new[1:]], end[-1])
                    kept = b"".join(data[x:y] for x, y in zip([0, *b.tolist()], [*a.tolist(), len(data)], strict=True))
                    out.append((len(data), int((b - a).sum()), len(a), kept))
                else:
                    out.append((len(data), 0, 0, data))
            columns = list(zip(*out, strict=True)) if out else [[]] * 4
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *(pa.array(c, pa.int64()) for c in columns[:3]), pa.array([hashlib.sha256(x).hexdigest() for x in columns[3]], pa.string()), pa.array(columns[3] if with_kept else [None] * len(out), pa.binary())], names=["k", "o", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"])

    return _with_lists(docs, lists, "left").mapInArrow(cut, "k long, o long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary")


def remove_repeats(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", length: int = 100, with_kept: bool = False, most_in_group: int = 5_000) -> DataFrame:
    """One row per document: key, ``n_bytes``, ``n_removed``, ``n_spans``, ``kept_sha256`` (and the ``kept`` bytes).

    Removed is each byte covered by a string of ``length`` bytes (at least twice 32) that also starts
    earlier, in a document of smaller key or before in the same one; strings never cross
    documents and are judged on the input. A null text is empty. A null key comes before all others; rows of
    one key are documents of their own, ordered by a hash of their text. Texts
    shorter than ``length`` stay whole. An empty table gives no row.
    """
    if length < 2 * GRAM:
        raise ValueError(f"length must be at least {2 * GRAM}")
    least = -(1 << 63)
    slim = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(least)).alias("k"), F.lit(0).cast("long").alias("o"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    if slim.groupBy("k").count().where("count > 1").limit(1).count():
        order = Window.partitionBy("k").orderBy(F.xxhash64("text"), "text")
        slim = stored(slim.withColumn("o", F.row_number().over(order).cast("long")), "repeats-rows")
    ranked = stored(_ranked(slim, length, most_in_group), "repeats-blocks")
    edges = stored(ranked.where("not late").groupBy("k", "o").agg(F.collect_list(F.struct("lo", "hi", "gram", "many")).alias("spans")), "repeats-edges")
    contexts = stored(_contexts(slim, edges, length), "repeats-contexts")
    every = ranked.where("late").select("k", "o", "lo", "hi").union(_late_runs(contexts.where("not many"), length)).union(_late_lots(contexts.where("many"), length, most_in_group))
    # spans of removed bytes that touch become one
    gap = F.col("lo") - F.max("hi").over(Window.partitionBy("k", "o").orderBy("lo", "hi").rowsBetween(Window.unboundedPreceding, -1))
    merged = every.withColumn("gap", gap).withColumn("island", F.sum(F.when(F.col("gap") <= length, 0).otherwise(1)).over(Window.partitionBy("k", "o").orderBy("lo", "hi")))
    merged = merged.groupBy("k", "o", "island").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"))
    covered = stored(merged.groupBy("k", "o").agg(F.collect_list(F.struct("lo", "hi")).alias("spans")), "repeats-spans")
    out = _cut(slim, covered, length, with_kept)
    kept = ["kept"] if with_kept else []
    return out.select(F.when(F.col("k") != least, F.col("k")).alias(id_col), "n_bytes", "n_removed", "n_spans", "kept_sha256", *kept)
