"""Token-ID output as sorted-string-table shards.

File: magic, data blocks, index, Bloom filter, footer of fixed size.
Data block: Zstandard of entries (varint shared key bytes, varint own key bytes, own key bytes, varint ids, ids in little endian of the
shard's width), then its CRC-32. Keys are 9 bytes: 0 for a null id or 1, then the id as big-endian with its sign flipped, so that
byte order is id order. Sparse index: the first key, place, length and running totals of each block. A key is found by its Bloom filter, a
binary search in the index, and a scan of one block.

Documents are dealt to shards by id range and sorted, each shard is written under a name of its attempt and then renamed, so a
retried task replaces its own file. Shards go to the shared folder through pyarrow's file systems.

Nulls: a null text is empty (its ids are the end id alone); null ids come first. Repeated ids keep all their rows, ordered by the
text's hash. An empty table makes no shard.
"""

from __future__ import annotations

import struct
import uuid
import zlib

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ptree_spark.llm.bytehash import groups_of, small
from ptree_spark.llm.rows import document_rows
from ptree_spark.llm.tokens import encoder
from ptree_spark.shipping import fresh_path, materialise, ship

MAGIC = b"TOKSST01"
FOOTER = struct.Struct("<QQQQQQBx8s")  # index place, index bytes, bloom place, bloom bytes, documents, ids, width, magic
BLOCK = 256 << 10
_MANIFEST = "shard int, path string, n_docs long, n_ids long, n_bytes long"


def key_of(doc_id: int | None) -> bytes:
    return bytes(9) if doc_id is None else b"\1" + struct.pack(">Q", doc_id + 2**63)


def id_of(key: bytes) -> int | None:
    return None if key[0] == 0 else struct.unpack(">Q", key[1:])[0] - 2**63


def _varint(n: int) -> bytes:
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    return bytes((*out, n))


def _read_varint(b: bytes, at: int) -> tuple[int, int]:
    n = shift = 0
    while True:
        x = b[at]
        at += 1
        n |= (x & 127) << shift
        if x < 128:
            return n, at
        shift += 7


def _bloom_places(key: bytes, bits: int, k: int = 7) -> np.ndarray:
    h = xxhash.xxh3_128_intdigest(key)
    a, b = h >> 64, h & (2**64 - 1) | 1
    return np.array([(a + i * b) % 2**64 % bits for i in range(k)])


class Writer:
    def __init__(self, out, width: int):
        self.out, self.width, self.place = out, width, 0
        self.index: list[tuple[bytes, int, int, int, int]] = []
        self.keys: list[bytes] = []
        self.docs = self.ids = 0
        self._begin()
        self._put(MAGIC)

    def _put(self, b: bytes):
        self.out.write(b)
        self.place += len(b)

    def _begin(self):
        self.parts, self.size, self.first, self.last, self.base = [], 0, None, b"", (self.docs, self.ids)

    def add(self, doc_id: int | None, ids: np.ndarray) -> None:
        key = key_of(doc_id)
        if self.first is None:
            self.first = key
        shared = next((i for i, (x, y) in enumerate(zip(key, self.last)) if x != y), min(len(key), len(self.last)))
        raw = ids.astype(f"<u{self.width}").tobytes()
        self.parts += [_varint(shared), _varint(len(key) - shared), key[shared:], _varint(len(ids)), raw]
        self.size += len(raw) + 16
        self.last = key
        if not self.keys or self.keys[-1] != key:
            self.keys.append(key)
        self.docs += 1
        self.ids += len(ids)
        if self.size >= BLOCK:
            self._flush()

    def _flush(self):
        if self.parts:
            b = zstandard.ZstdCompressor(level=1).compress(b"".join(self.parts))
            b += struct.pack("<I", zlib.crc32(b))
            self.index.append((self.first, self.place, len(b), *self.base))
            self._put(b)
        self._begin()

    def close(self) -> None:
        self._flush()
        index = b"".join(k + struct.pack("<QQQQ", *rest) for k, *rest in self.index)
        bits = max(64, 10 * len(self.keys))
        bloom = np.zeros(bits, bool)
        for k in self.keys:
            bloom[_bloom_places(k, bits)] = True
        bloom_b = struct.pack("<Q", bits) + np.packbits(bloom).tobytes()
        at = self.place
        self._put(index)
        self._put(bloom_b)
        self._put(FOOTER.pack(at, len(index), at + len(index), len(bloom_b), self.docs, self.ids, self.width, MAGIC))


class Reader:
    """A shard file (seekable); entries by scan, or by key."""

    ENTRY = struct.Struct("<9sQQQQ")

    def __init__(self, f):
        self.f = f
        end = f.seek(0, 2)
        at, n, bat, bn, self.docs, self.ids, self.width, magic = FOOTER.unpack(self._at(end - FOOTER.size, FOOTER.size))
        if magic != MAGIC:
            raise ValueError("not a token shard")
        self.index = list(self.ENTRY.iter_unpack(self._at(at, n)))
        b = self._at(bat, bn)
        self.bits = struct.unpack_from("<Q", b)[0]
        self.bloom = np.frombuffer(b, np.uint8, offset=8)

    def _at(self, place: int, n: int) -> bytes:
        self.f.seek(place)
        return self.f.read(n)

    def block(self, i: int):
        _, place, n, docs, ids = self.index[i]
        b = self._at(place, n)
        if zlib.crc32(b[:-4]) != struct.unpack("<I", b[-4:])[0]:
            raise ValueError(f"block {i} is damaged")
        b, at, key, kind = zstandard.ZstdDecompressor().decompress(b[:-4]), 0, b"", f"<u{self.width}"
        while at < len(b):
            shared, at = _read_varint(b, at)
            own, at = _read_varint(b, at)
            key = key[:shared] + b[at : at + own]
            n, at = _read_varint(b, at + own)
            yield key, ids, np.frombuffer(b, kind, n, at)
            ids += n
            at += n * self.width

    def scan(self):
        """(id, ids before it in the shard, ids) in order."""
        for i in range(len(self.index)):
            for key, before, ids in self.block(i):
                yield id_of(key), before, ids

    def lookup(self, doc_id: int | None) -> list[np.ndarray]:
        """The ids of every row with this id."""
        key = key_of(doc_id)
        if not all(self.bloom[p >> 3] >> (7 - (p & 7)) & 1 for p in _bloom_places(key, self.bits).tolist()):
            return []
        lo, hi = 0, len(self.index)
        while lo < hi:  # first block whose first key is not below the key
            mid = (lo + hi) // 2
            lo, hi = (mid + 1, hi) if self.index[mid][0] < key else (lo, mid)
        out = []
        for i in range(max(0, lo - 1), len(self.index)):
            if self.index[i][0] > key:
                break
            out += [ids.copy() for k, _, ids in self.block(i) if k == key]
        return out


def _file_system(path: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(path)


def _write(tokenizer: str, folder: str, end_id: int):
    def go(batches):
        from pyspark import TaskContext

        shard = TaskContext.get().partitionId()
        enc = encoder(tokenizer)
        files, root = _file_system(folder)
        files.create_dir(root, recursive=True)
        name, tmp = f"{root}/shard-{shard:07d}.sst", f"{root}/.{shard}-{uuid.uuid4().hex}"
        width = max(np.dtype(enc.width).itemsize, 2 if end_id < 1 << 16 else 4)
        w = None
        for b in small(batches, 2500):
            ids, texts = b.column("doc_id").to_pylist(), [t or "" for t in b.column("text").to_pylist()]
            for i, j in groups_of([len(t) for t in texts], 6 << 20):
                if w is None:
                    out = files.open_output_stream(tmp)
                    w = Writer(out, width)
                for d, x in zip(ids[i:j], enc(texts[i:j])):
                    w.add(d, np.append(x, np.array([end_id], np.uint32)))
        if w is not None:
            w.close()
            out.close()
            files.move(tmp, name)
            yield pa.RecordBatch.from_pylist([{"shard": shard, "path": f"{folder}/shard-{shard:07d}.sst", "n_docs": w.docs, "n_ids": w.ids, "n_bytes": w.place}], schema=pa.schema([("shard", pa.int32()), ("path", pa.string()), ("n_docs", pa.int64()), ("n_ids", pa.int64()), ("n_bytes", pa.int64())]))

    return go


def write_shards(docs: DataFrame, tokenizer: str, *, end_id: int = 2, folder: str | None = None, shards: int | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Writes the shards and returns their stored manifest: shard, path, n_docs, n_ids, n_bytes, first (ids in the shards before)."""
    spark = docs.sparkSession
    ship(spark)
    folder = folder or fresh_path(spark, "token-shards")
    own = document_rows(docs, id_col, text_col).select("doc_id", "text")
    shards = shards or max(1, own.rdd.getNumPartitions())
    dealt = own.repartitionByRange(shards, F.col("doc_id").asc_nulls_first()).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), F.xxhash64("text"))
    manifest = materialise(dealt.mapInArrow(_write(tokenizer, folder, end_id), _MANIFEST), "manifest")
    before = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    return materialise(manifest.withColumn("first", F.coalesce(F.sum("n_ids").over(before), F.lit(0)).cast("long")), "manifest-placed")


def _read(batches):
    for b in batches:
        for path, first in zip(b.column("path").to_pylist(), b.column("first").to_pylist()):
            files, name = _file_system(path)
            rows: list[tuple] = []
            with files.open_input_file(name) as f:
                for doc_id, before, ids in Reader(f).scan():
                    rows.append((doc_id, first + before, len(ids), zlib.crc32(ids.astype("<u4").tobytes())))
            for i in range(0, len(rows), 20_000):
                cols = list(zip(*rows[i : i + 20_000]))
                yield pa.record_batch({n: pa.array(c, pa.int64()) for n, c in zip(("doc_id", "start", "n_tokens", "ids_crc32"), cols)})


def read_shards(manifest: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document in the shards of a manifest."""
    n = max(1, manifest.count())
    return manifest.select("path", "first").repartition(n, "path").mapInArrow(_read, "doc_id long, start long, n_tokens long, ids_crc32 long")


def op9_token_sstables(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ptree_spark import _tokenizer_assets

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return read_shards(write_shards(docs, _tokenizer_assets.path("byte_bpe_50k.json")))
