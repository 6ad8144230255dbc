"""Token ids in sorted-string-table shards.

A shard holds documents in ascending key order. Its file is

    block*   records of: shared and further key length, value length (varints), the key's further bytes, the ids
    index    for each block its first key, offset, length and number of records
    filter   a Bloom filter over the keys
    footer   counts, the places of index and filter, the width of an id, and a magic number

The first key of a block is whole, so that a lookup asks the filter, searches the sparse index by halves and reads one
block. Keys are nine bytes that sort as the ids do, null first. Rows with one id are records with one key, in the order of a hash of
their texts; many of them may fill several shards, so a lookup asks every shard whose range of keys holds the key.

`write` deals the texts out by ranges of doc_id once, encodes them in the task that writes the shard and returns a manifest of
the files that finished tasks wrote; a task that is run again writes another file and the manifest names one of them.
`read` streams blocks. Null texts are empty and hold the end id alone. An empty table gives an empty manifest.
Further columns are ignored. Memory of a task: one block, the keys of its shard and one Arrow batch of texts, also where a third of the rows have one id.
"""

from __future__ import annotations

import json
import re
import struct
import uuid
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from evograph.llm.common import new_folder, written

MAGIC = b"EVOSST01"
FOOTER = struct.Struct("<QQQQQQHBx8s")  # records, ids, index at, index bytes, filter at, filter bytes, hashes, width, magic
BLOCK = 64 * 1024
BITS_PER_KEY, HASHES = 10, 7
#: Texts that are encoded together.
TEXTS = 256
#: Entries after which a task's memory of encoded pieces starts anew.
MEMO = 1_500_000

MANIFEST = "shard int, path string, n_docs long, n_ids long"


class Encoder:
    """A tokenizer file. Byte-level BPE without a normalizer encodes piece by piece; a piece is encoded once and remembered.

    Texts with added tokens in them, or with characters whose class could differ between the two regex engines,
    are encoded whole. The ids are the library's in every case.
    """

    def __init__(self, path: str) -> None:
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        told = json.loads(self.library.to_str())
        before = told.get("pre_tokenizer") or {}
        self.by_piece = told.get("normalizer") is None and before.get("type") == "ByteLevel" and before.get("use_regex", True) and not before.get("add_prefix_space")
        self.width = 2 if self.library.get_vocab_size(with_added_tokens=True) <= 65536 else 4
        self.added = [t["content"] for t in told.get("added_tokens", [])]
        if self.by_piece:
            # Letters up to U+024F; texts with anything else, or with characters that are numbers or spaces to some engines only, are odd.
            letters = "A-Za-zªµºÀ-ÖØ-öø-ɏ"
            # Fixed value: the pre-tokenizer's pattern, with its classes written out.
            self.pieces = re.compile(rf"'s|'t|'re|'ve|'m|'ll|'d| ?[{letters}]+| ?[0-9]+| ?[^\s{letters}0-9]+|\s+(?!\S)|\s+").findall
            self.beyond = re.compile(r"[^\x00-ɏ]|[²³¹¼-¾]").search
            self.memo: dict[str, bytes] = {}
            # A character that is a piece of its own wherever it stands, and an id of its own.
            self.comma = "\x00"
            found = self.library.encode(self.comma, add_special_tokens=False).ids
            self.comma_id = found[0] if len(found) == 1 else None

    def _whole(self, text: str) -> bytes:
        return np.asarray(self.library.encode(text, add_special_tokens=False).ids, f"<u{self.width}").tobytes()

    def _learn(self, pieces: set[str]) -> None:
        """Encode pieces that are new. Words go to the library as one text, with a character between them that never joins a word."""
        words = [p for p in pieces if p.strip(" ").isalpha()] if self.comma_id is not None else []
        if words:
            ids = np.asarray(self.library.encode_batch_fast([self.comma.join(words)], add_special_tokens=False)[0].ids, f"<u{self.width}")
            data, w = ids.tobytes(), self.width
            ends = np.append(np.flatnonzero(ids == self.comma_id), len(ids)).tolist()
            starts = [0, *(e + 1 for e in ends[:-1])]
            self.memo.update((word, data[w * i : w * j]) for word, i, j in zip(words, starts, ends, strict=True))
        for p in pieces.difference(words):
            self.memo[p] = self._whole(p)

    def odd(self, text: str) -> bool:
        """Whether the text has to be encoded whole."""
        return any(c in text for c in ("\x1c", "\x1d", "\x1e", "\x1f", "\x85", *self.added)) or not text.isascii() and bool(self.beyond(text))

    def encode_all(self, texts: list[str]) -> list[bytes]:
        if not self.by_piece:
            return [self._whole(t) for t in texts]
        split = [None if self.odd(t) else self.pieces(t) for t in texts]
        if len(self.memo) > MEMO:
            self.memo.clear()
        self._learn(set().union(*(p for p in split if p)).difference(self.memo))
        known = self.memo.__getitem__
        return [self._whole(t) if p is None else b"".join(map(known, p)) for t, p in zip(texts, split, strict=True)]


@lru_cache(2)
def encoder(path: str) -> Encoder:
    return Encoder(path)


def key_of(doc_id: int | None) -> bytes:
    return b"\x00" if doc_id is None else b"\x01" + ((doc_id + (1 << 63)) & (1 << 64) - 1).to_bytes(8, "big")


def id_of(key: bytes) -> int | None:
    return None if key == b"\x00" else int.from_bytes(key[1:], "big") - (1 << 63)


def _varint(n: int) -> bytes:
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    out.append(n)
    return bytes(out)


def _unvarint(data: bytes, at: int) -> tuple[int, int]:
    n = shift = 0
    while True:
        b = data[at]
        at += 1
        n |= (b & 127) << shift
        if b < 128:
            return n, at
        shift += 7


def _hashes(key: bytes, bits: int) -> list[int]:
    a, b = zlib.crc32(key), zlib.crc32(key, 0x9E3779B9) | 1
    return [(a + k * b) % bits for k in range(HASHES)]


class ShardWriter:
    """Writes records in ascending key order to an open stream."""

    def __init__(self, out, width: int) -> None:
        self.out, self.width, self.at, self.n_ids = out, width, 0, 0
        self.block, self.index, self.keys, self.first, self.last, self.in_block = bytearray(), [], [], b"", b"", 0

    def add(self, key: bytes, value: bytes) -> None:
        if self.keys and key < self.last:
            raise ValueError("keys must ascend")
        shared = 0
        if self.in_block:
            while shared < min(len(key), len(self.last)) and key[shared] == self.last[shared]:
                shared += 1
        else:
            self.first = key
        self.block += _varint(shared) + _varint(len(key) - shared) + _varint(len(value)) + key[shared:] + value
        self.in_block += 1
        self.last = key
        self.keys.append(key)
        self.n_ids += len(value) // self.width
        if len(self.block) >= BLOCK:
            self._flush()

    def _put(self, data: bytes) -> int:
        self.out.write(data)
        self.at += len(data)
        return self.at - len(data)

    def _flush(self) -> None:
        if self.in_block:
            n = len(self.block)
            self.index.append((self.first, self._put(bytes(self.block)), n, self.in_block))
            self.block, self.in_block = bytearray(), 0

    def close(self) -> None:
        self._flush()
        index = b"".join(_varint(len(k)) + k + _varint(at) + _varint(n) + _varint(c) for k, at, n, c in self.index)
        bits = max(64, BITS_PER_KEY * len(self.keys))
        bloom = np.zeros((bits + 7) // 8, np.uint8)
        for k in self.keys:
            for h in _hashes(k, bits):
                bloom[h >> 3] |= 1 << (h & 7)
        index_at, bloom_at = self._put(index), self._put(bloom.tobytes())
        self._put(FOOTER.pack(len(self.keys), self.n_ids, index_at, len(index), bloom_at, len(bloom), HASHES, self.width, MAGIC))
        self.bits = bits


class Shard:
    """Reads a shard file: `get` one key, or `records` in order."""

    def __init__(self, path: str) -> None:
        fs, place = pafs.FileSystem.from_uri(path)
        self.file = fs.open_input_file(place)
        size = self.file.size()
        foot = FOOTER.unpack(self.file.read_at(FOOTER.size, size - FOOTER.size))
        self.n, self.n_ids, index_at, index_n, bloom_at, bloom_n, _, self.width, magic = foot
        if magic != MAGIC:
            raise ValueError(f"{path} is no shard")
        self.bits, self.bloom = max(64, BITS_PER_KEY * self.n), self.file.read_at(bloom_n, bloom_at)
        data, at, self.index = self.file.read_at(index_n, index_at), 0, []
        while at < len(data):
            n, at = _unvarint(data, at)
            key, at = data[at : at + n], at + n
            place, at = _unvarint(data, at)
            length, at = _unvarint(data, at)
            count, at = _unvarint(data, at)
            self.index.append((key, place, length, count))

    def _block(self, k: int) -> Iterator[tuple[bytes, bytes]]:
        _, place, length, count = self.index[k]
        data, at, key = self.file.read_at(length, place), 0, b""
        for _ in range(count):
            shared, at = _unvarint(data, at)
            more, at = _unvarint(data, at)
            n, at = _unvarint(data, at)
            key = key[:shared] + data[at : at + more]
            at += more
            yield key, data[at : at + n]
            at += n

    def records(self) -> Iterator[tuple[bytes, bytes]]:
        for k in range(len(self.index)):
            yield from self._block(k)

    def get(self, doc_id: int | None) -> list[np.ndarray]:
        """The ids of every record with this key."""
        key = key_of(doc_id)
        if not all(self.bloom[h >> 3] >> (h & 7) & 1 for h in _hashes(key, self.bits)):
            return []
        low, high = 0, len(self.index)  # the last block whose first key is below the key: equal keys may start in it
        while low < high:
            mid = (low + high) // 2
            low, high = (mid + 1, high) if self.index[mid][0] < key else (low, mid)
        found = []
        for k in range(max(0, low - 1), len(self.index)):
            if self.index[k][0] > key:
                break
            found += [np.frombuffer(v, f"<u{self.width}") for x, v in self._block(k) if x == key]
        return found


def _encoded(batches: Iterator[pa.RecordBatch], enc: Encoder) -> Iterator[tuple[int | None, bytes]]:
    """(doc_id, ids) in the order of the rows, some hundred texts at a time."""
    for batch in batches:
        for at in range(0, batch.num_rows, TEXTS):
            part = batch.slice(at, TEXTS)
            yield from zip(part.column(0).to_pylist(), enc.encode_all(part.column(1).to_pylist()), strict=True)


def write(docs: DataFrame, tokenizer: str, end_id: int, folder: str | None = None, shards: int | None = None) -> DataFrame:
    """Write the shards; the manifest, kept in the shared folder. tokenizer: the path of its file on every machine."""
    folder = folder or new_folder(docs.sparkSession, "token-shards")
    own = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    # The hash divides the rows of one id among ranges, too.
    order = F.col("doc_id").asc_nulls_first(), F.xxhash64("text")
    dealt = own.repartitionByRange(shards, *order) if shards else own.repartitionByRange(*order)

    def one_shard(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        enc, writer, out = encoder(tokenizer), None, None
        end = np.asarray([end_id], f"<u{enc.width}").tobytes()
        path = f"{folder}/shard-{TaskContext.get().partitionId():06d}-{uuid.uuid4().hex}.sst"
        for doc_id, ids in _encoded(batches, enc):
            if writer is None:
                fs, place = pafs.FileSystem.from_uri(path)
                fs.create_dir(place.rsplit("/", 1)[0], recursive=True)
                out = fs.open_output_stream(place)
                writer = ShardWriter(out, enc.width)
            writer.add(key_of(doc_id), ids + end)
        if writer is not None:
            writer.close()
            out.close()
            yield pa.RecordBatch.from_pydict({"shard": pa.array([TaskContext.get().partitionId()], pa.int32()), "path": [path], "n_docs": [len(writer.keys)], "n_ids": [writer.n_ids]})

    return written(dealt.sortWithinPartitions(*order).mapInArrow(one_shard, MANIFEST), "token-manifest")


def read(manifest: DataFrame) -> DataFrame:
    """From the files: doc_id, start (ids before it in all shards), n_tokens, ids_crc32 of the ids as 32-bit integers, ids."""
    before = W.orderBy("shard").rowsBetween(W.unboundedPreceding, -1)  # a row for each file
    placed = manifest.withColumn("base", F.coalesce(F.sum("n_ids").over(before), F.lit(0)))
    files = max(1, manifest.count())

    def stream(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, base in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                rows: list[tuple] = []
                held, shard = 0, Shard(path)
                for key, value in shard.records():
                    ids = np.frombuffer(value, f"<u{shard.width}").astype("<u4").tobytes()
                    rows.append((id_of(key), base, len(ids) // 4, zlib.crc32(ids), ids))
                    base += len(ids) // 4
                    held += len(ids)
                    if held > 8 << 20 or len(rows) >= 10_000:
                        yield _batch(rows)
                        rows, held = [], 0
                if rows:
                    yield _batch(rows)

    return placed.select("path", "base").repartition(files, "path").mapInArrow(stream, "doc_id long, start long, n_tokens long, ids_crc32 long, ids binary")


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    types = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary())
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=["doc_id", "start", "n_tokens", "ids_crc32", "ids"])
