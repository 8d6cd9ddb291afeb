"""Token ids as binary shards with a minimal perfect hash index from document keys to their places.

Documents are range-partitioned by key into shards of about equal bytes; each task writes its ids to one shard file,
in ascending order of key. Index files, one per hash partition of the keys, hold a
minimal perfect hash (bucket pilots and a remap of overflowing slots), a stored
fingerprint per slot, and shard, offset and length, so that a key is looked up in
constant time and a foreign key is recognised. Ids are read by their places, never a
whole shard: keys asked for together are dealt by stretches of a shard. Files are written through
pyarrow's file systems, so the shared folder may be local or an object store.
"""

from __future__ import annotations

import io
import struct
import uuid
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from walkprox.llm.common import shared_path, shuffle_partitions, stored
from walkprox.llm.pretokens import encoder, text_slices, vocabulary_path
from walkprox.llm.shingles import mix

MAGIC = b"IDS1"
HEADER = struct.Struct("<4sI")


def _fs(uri: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri if "://" in uri else uri.replace("file:/", "file:///", 1) if uri.startswith("file:/") else "file://" + uri)


def _open_for_write(uri: str):
    system, path = _fs(uri)
    system.create_dir(path.rsplit("/", 1)[0], recursive=True)
    return system.open_output_stream(path)


def _read(uri: str) -> bytes:
    system, path = _fs(uri)
    with system.open_input_file(path) as f:
        return f.read()


def read_ids(uri: str, at: np.ndarray, n: np.ndarray, most: int = 1 << 20) -> Iterator[np.ndarray]:
    """The ids at some places of a shard, in ascending order of place; neighbours are read together, about ``most`` ids at a time."""
    system, path = _fs(uri)
    with system.open_input_file(path) as f:
        kind = shard_kind(f.read_at(HEADER.size, 0))
        first = 0
        while first < len(at):
            last = first + 1
            while last < len(at) and at[last] + n[last] - at[first] <= most and at[last] - at[last - 1] - n[last - 1] <= most // 16:
                last += 1
            size = int(at[last - 1] + n[last - 1] - at[first])
            ids = np.frombuffer(f.read_at(size * kind.itemsize, HEADER.size + int(at[first]) * kind.itemsize), kind)
            for a, m in zip((at[first:last] - at[first]).tolist(), n[first:last].tolist(), strict=True):
                yield ids[a : a + m]
            first = last


def shard_header(width: int) -> bytes:
    return HEADER.pack(MAGIC, width)


def shard_kind(header: bytes) -> np.dtype:
    magic, width = HEADER.unpack(header)
    if magic != MAGIC:
        raise ValueError("not a shard of ids")
    return np.dtype(f"<u{width}")


# -- minimal perfect hash ------------------------------------------------------------


def key_hashes(keys: np.ndarray, ordinals: np.ndarray, seed: int) -> np.ndarray:
    """64-bit hash of a key and its ordinal among rows with that key."""
    with np.errstate(over="ignore"):
        return mix(mix(keys.astype(np.int64).view(np.uint64) + np.uint64(seed) * np.uint64(0x9E3779B97F4A7C15)) + ordinals.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


@dataclass
class PerfectHash:
    """Slots 0..n-1 for n different 64-bit hashes."""

    n: int
    slots: int
    pilots: np.ndarray
    remap: np.ndarray

    @staticmethod
    def build(hashes: np.ndarray, per_bucket: float = 4.0, load: float = 0.97) -> PerfectHash | None:
        """None where two hashes are equal."""
        n = len(hashes)
        if len(np.unique(hashes)) < n:
            return None
        slots = max(1, int(np.ceil(n / load)))
        buckets = max(1, int(np.ceil(n / per_bucket)))
        bucket = ((hashes >> np.uint64(32)) % np.uint64(buckets)).astype(np.int64)
        order = np.argsort(bucket, kind="stable")
        size = np.bincount(bucket, minlength=buckets)
        first = np.cumsum(size) - size
        taken, pilots = np.zeros(slots, bool), np.zeros(buckets, np.uint32)
        block = 64
        tries = mix(np.arange(block, dtype=np.uint64) + np.uint64(1))
        for b in np.argsort(-size, kind="stable").tolist():
            k = int(size[b])
            if not k:
                break
            own = hashes[order[first[b] : first[b] + k]]
            base = 0
            while True:
                if base:
                    tries_now = mix(np.arange(base, base + block, dtype=np.uint64) + np.uint64(1))
                else:
                    tries_now = tries
                at = (mix(own[None, :] ^ tries_now[:, None]) % np.uint64(slots)).astype(np.int64)
                good = ~taken[at].any(axis=1)
                if k > 1 and good.any():
                    s = np.sort(at, axis=1)
                    good &= (s[:, 1:] != s[:, :-1]).all(axis=1)
                if good.any():
                    pick = int(np.argmax(good))
                    taken[at[pick]] = True
                    pilots[b] = base + pick
                    break
                base += block
        over = np.flatnonzero(taken[n:])
        remap = np.zeros(slots - n, np.int64)
        remap[over] = np.flatnonzero(~taken[:n])
        return PerfectHash(n, slots, pilots, remap)

    def slot(self, hashes: np.ndarray) -> np.ndarray:
        bucket = ((hashes >> np.uint64(32)) % np.uint64(len(self.pilots))).astype(np.int64)
        at = (mix(hashes ^ mix(self.pilots[bucket].astype(np.uint64) + np.uint64(1))) % np.uint64(self.slots)).astype(np.int64)
        over = at >= self.n
        at[over] = self.remap[at[over] - self.n]
        return at


def build_index(keys: np.ndarray, ordinals: np.ndarray, places: dict[str, np.ndarray]) -> bytes:
    """An index file's bytes; a seed under which two keys clash is replaced by the next."""
    for seed in range(1, 100):
        table = PerfectHash.build(key_hashes(keys, ordinals, seed))
        if table is not None:
            break
    else:
        raise ValueError("a key and ordinal occurs twice")
    at = table.slot(key_hashes(keys, ordinals, seed))
    held = {"seed": np.array([seed, table.n, table.slots]), "pilots": table.pilots, "remap": table.remap, "fingerprint": np.zeros(table.n, np.uint32)}
    held["fingerprint"][at] = (key_hashes(keys, ordinals, seed + 1000) >> np.uint64(32)).astype(np.uint32)
    for name, values in places.items():
        held[f"p_{name}"] = np.zeros(table.n, values.dtype)
        held[f"p_{name}"][at] = values
    out = io.BytesIO()
    np.savez(out, **held)
    return out.getvalue()


class Index:
    """One index file."""

    def __init__(self, data: bytes):
        held = np.load(io.BytesIO(data))
        self.seed, n, slots = map(int, held["seed"])
        self.table = PerfectHash(n, slots, held["pilots"], held["remap"])
        self.fingerprint = held["fingerprint"]
        self.places = {k[2:]: held[k] for k in held.files if k.startswith("p_")}

    def find(self, keys: np.ndarray, ordinals: np.ndarray) -> tuple[np.ndarray, dict[str, np.ndarray]]:
        """Whether each key is there (by fingerprint), and its place."""
        at = self.table.slot(key_hashes(keys, ordinals, self.seed))
        print_ = (key_hashes(keys, ordinals, self.seed + 1000) >> np.uint64(32)).astype(np.uint32)
        return self.fingerprint[at] == print_, {k: v[at] for k, v in self.places.items()}


# -- the store ------------------------------------------------------------------------

#: Text that a shard holds at most on average, and ids of a shard that one task reads.
SHARD_BYTES, STRETCH = 256 << 20, 16 << 20
#: A null key is stored under this number with an ordinal of its own.
NULL_KEY = -(1 << 63)


class TokenStore:
    """A written store: where its shards and index files are."""

    def __init__(self, rows: DataFrame, shards: DataFrame, index: DataFrame, keys_per_index: int, parts: int):
        self.rows, self.shards, self.index, self.keys_per_index, self.parts = rows, shards, index, keys_per_index, parts

    @staticmethod
    def write(docs: DataFrame, vocabulary: str = "byte_bpe_50k.json", *, id_col: str = "doc_id", text_col: str = "text", end_id: int = 0, shards: int | None = None, keys_per_index: int = 50_000) -> TokenStore:
        """Encode and write all documents. Keys are integers; a null key comes first, repeated keys are numbered in the order of their texts' hashes."""
        spark, path = docs.sparkSession, vocabulary_path(vocabulary)
        place = shared_path(spark, "token-store")
        slim = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NULL_KEY)).alias("key"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
        tie = F.xxhash64("text")
        if shards is None:
            size = docs.agg(F.sum(F.octet_length(text_col))).first()[0] or 0
            shards = max(shuffle_partitions(spark), -(-size // SHARD_BYTES))
        ordered = slim.repartitionByRange(int(shards), "key", tie).sortWithinPartitions("key", tie)

        def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            enc = encoder(path)
            kind = np.dtype("<u2") if max(enc.vocabulary_size, end_id + 1) <= 1 << 16 else np.dtype("<u4")
            shard = TaskContext.get().partitionId()
            uri, out, at = f"{place}/shard-{shard:06d}-{uuid.uuid4().hex}.ids", None, 0
            try:
                for batch in batches:
                    n = np.zeros(batch.num_rows, np.int64)
                    for first, texts in text_slices(batch.column(1)):
                        for i, ids in enumerate(enc.encode(texts), first):
                            if out is None:
                                out = _open_for_write(uri)
                                out.write(shard_header(kind.itemsize))
                            out.write(np.append(ids, np.uint32(end_id)).astype(kind).tobytes())
                            n[i] = len(ids) + 1
                    ends = at + np.cumsum(n)
                    m = batch.num_rows
                    yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.full(m, shard, np.int64)), pa.array(ends - n), pa.array(n), pa.array([uri] * m, pa.string())], names=["key", "shard", "at", "n", "file"])
                    at = int(ends[-1]) if m else at
            finally:
                if out is not None:
                    out.close()

        rows = stored(ordered.mapInArrow(write, "key long, shard long, at long, n long, file string"), "token-rows")
        totals = rows.groupBy("shard").agg(F.sum("n").alias("ids"), F.first("file").alias("file"))
        before = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
        shard_table = stored(totals.select("shard", "file", "ids", F.coalesce(F.sum("ids").over(before), F.lit(0)).alias("base")), "token-shards")
        numbered = rows.withColumn("ord", F.row_number().over(Window.partitionBy("key").orderBy("shard", "at")).cast("long") - 1)
        parts = max(1, -(-rows.count() // keys_per_index))
        numbered = stored(numbered.select("key", "ord", F.pmod(F.xxhash64("key", "ord"), F.lit(parts)).alias("part"), "shard", "at", "n"), "token-places")

        def index(pdf: pd.DataFrame) -> pd.DataFrame:
            uri = f"{place}/index-{int(pdf['part'].iat[0]):06d}-{uuid.uuid4().hex}.npz"
            with _open_for_write(uri) as f:
                f.write(build_index(pdf["key"].to_numpy(), pdf["ord"].to_numpy(), {c: pdf[c].to_numpy() for c in ("shard", "at", "n")}))
            return pd.DataFrame({"part": pdf["part"].iloc[:1], "index_file": [uri]})

        index_table = stored(numbered.groupBy("part").applyInPandas(index, "part long, index_file string"), "token-index")
        return TokenStore(numbered.select("key", "ord"), shard_table, index_table, keys_per_index, parts)

    def locate(self, keys: DataFrame) -> DataFrame:
        """``key, ord, shard, at, n`` of the wanted ``(key, ord)`` rows, by the index; unknown keys give no row."""

        def look(pdf: pd.DataFrame) -> pd.DataFrame:
            found, places = Index(_read(pdf["index_file"].iat[0])).find(pdf["key"].to_numpy(), pdf["ord"].to_numpy())
            out = pd.DataFrame({"key": pdf["key"], "ord": pdf["ord"], **places})
            return out[found]

        asked = keys.select("key", "ord", F.pmod(F.xxhash64("key", "ord"), F.lit(self.parts)).alias("part"))
        return asked.join(self.index, "part").groupBy("part").applyInPandas(look, "key long, ord long, shard long, at long, n long")

    def read(self, keys: DataFrame, *, with_ids: bool = False) -> DataFrame:
        """``key, ord, start, n_tokens, ids_crc32`` (and the ids) of the wanted rows, read from the shard files."""

        def fetch(pdf: pd.DataFrame) -> pd.DataFrame:
            pdf = pdf.sort_values("at", ignore_index=True)
            out = {"n_tokens": [], "ids_crc32": [], "ids": []}
            for x in read_ids(pdf["file"].iat[0], pdf["at"].to_numpy(), pdf["n"].to_numpy()):
                out["n_tokens"].append(len(x))
                out["ids_crc32"].append(zlib.crc32(x.astype("<u4").tobytes()))
                if with_ids:
                    out["ids"].append(x.astype(np.int64))
            found = pd.DataFrame({"key": pdf["key"], "ord": pdf["ord"], "start": pdf["base"] + pdf["at"], "n_tokens": out["n_tokens"], "ids_crc32": out["ids_crc32"]})
            return found.assign(ids=out["ids"]) if with_ids else found

        schema = "key long, ord long, start long, n_tokens long, ids_crc32 long" + (", ids array<long>" if with_ids else "")
        placed = self.locate(keys).join(self.shards, "shard").withColumn("stretch", F.floor(F.col("at") / STRETCH))
        return placed.groupBy("shard", "stretch").applyInPandas(fetch, schema)


def token_file(docs: DataFrame, vocabulary: str = "byte_bpe_50k.json", *, id_col: str = "doc_id", **how) -> DataFrame:
    """Write a store and read every document back through its index: key, ``start``, ``n_tokens``, ``ids_crc32``.

    A null text is empty and holds the end id alone. Repeated keys keep a row each; null keys
    come first. An empty table gives no row and no shard. Extra columns are ignored.
    """
    store = TokenStore.write(docs, vocabulary, id_col=id_col, **how)
    out = store.read(store.rows)
    return out.select(F.when(F.col("key") != NULL_KEY, F.col("key")).alias(id_col), "start", "n_tokens", "ids_crc32")
