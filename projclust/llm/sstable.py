"""Token ids of documents in sorted-string-table shards.

Documents are range-partitioned by id; each task sorts its range, encodes the texts and
writes one shard. A shard holds blocks of entries in key order (a key is the id as eight
order-preserving bytes; of each key only what differs from the previous one is stored,
with a full key at each restart), then a Bloom filter of the keys, a sparse index with
the first key of each block, and a footer of fixed length that locates both. A lookup
reads the footer, asks the Bloom filter, bisects the index and reads one block.

Positions: an entry knows the ids before it in its shard; the manifest's running sum over
shards in key order adds those of the shards before.

Edge cases: null text = no tokens but the end id; null doc_id is stored under the lowest
key of all and read back as null; rows tied on doc_id are kept, ordered by the hash of
the text, and a lookup returns all of them; empty tables give no shards; extra columns
are ignored. A block closes once it holds ``block_bytes``; one long document is a block
of its own. Blocks are zstd-compressed and carry a CRC.
"""

from __future__ import annotations

import bisect
import re
import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from projclust.llm.store import open_store, tidy
from projclust.llm.warc_zip import spread
from projclust.session import new_shared_path, ship_package, written

MAGIC = b"TOKSST01"
#: bloom at, bloom length, index at, index length, entries, tokens, bytes a token, hashes, magic
FOOTER = struct.Struct("<QQQQQQBB8s")
RESTART = 16
NULL_KEY = b""


def key_of(doc_id: int | None) -> bytes:
    return NULL_KEY if doc_id is None else struct.pack(">Q", (doc_id + (1 << 63)) & (2**64 - 1))


def id_of(key: bytes) -> int | None:
    return None if key == NULL_KEY else struct.unpack(">Q", key)[0] - (1 << 63)


class Bloom:
    """k bits a key from two halves of its XXH64."""

    def __init__(self, bits: bytearray, k: int):
        self.bits, self.k = bits, k

    @classmethod
    def sized(cls, n: int, bits_per_key: int = 10) -> Bloom:
        return cls(bytearray(max(8, (n * bits_per_key + 7) // 8)), 7)

    def _at(self, key: bytes) -> Iterator[int]:
        h = xxhash.xxh64_intdigest(key)
        a, b, m = h & 0xFFFFFFFF, (h >> 32) | 1, 8 * len(self.bits)
        return ((a + i * b) % m for i in range(self.k))

    def add(self, key: bytes) -> None:
        for x in self._at(key):
            self.bits[x >> 3] |= 1 << (x & 7)

    def __contains__(self, key: bytes) -> bool:
        return all(self.bits[x >> 3] >> (x & 7) & 1 for x in self._at(key))


class ShardWriter:
    """Entries must come in key order."""

    def __init__(self, stream, width: int, block_bytes: int = 1 << 16):
        self.stream, self.width, self.block_bytes = stream, width, block_bytes
        self.at, self.tokens = 0, 0
        self.keys: list[bytes] = []
        self.index: list[tuple[bytes, int, int]] = []
        self.packer = zstandard.ZstdCompressor(level=1)
        self._open()

    def _open(self) -> None:
        self.parts: list[bytes] = []
        self.held, self.in_block, self.last = 0, 0, b""

    def add(self, key: bytes, ids: bytes) -> None:
        if not self.parts:
            self.first = key
        shared = 0
        if self.in_block % RESTART:
            limit = min(len(key), len(self.last))
            while shared < limit and key[shared] == self.last[shared]:
                shared += 1
        self.parts += (struct.pack("<BBQI", shared, len(key) - shared, self.tokens, len(ids) // self.width), key[shared:], ids)
        self.held += len(ids) + 16
        self.in_block += 1
        self.last = key
        self.tokens += len(ids) // self.width
        self.keys.append(key)
        if self.held >= self.block_bytes:
            self._close_block()

    def _put(self, data: bytes) -> tuple[int, int]:
        at = self.at
        self.stream.write(data)
        self.at += len(data)
        return at, len(data)

    def _close_block(self) -> None:
        raw = b"".join(self.parts)
        at, n = self._put(struct.pack("<I", zlib.crc32(raw)) + self.packer.compress(raw))
        self.index.append((self.first, at, n))
        self._open()

    def close(self) -> None:
        if self.parts:
            self._close_block()
        bloom = Bloom.sized(len(self.keys))
        for k in self.keys:
            bloom.add(k)
        where = self._put(bytes(bloom.bits))
        index = b"".join(struct.pack("<BQI", len(k), at, n) + k for k, at, n in self.index)
        self._put(index)
        self._put(FOOTER.pack(*where, self.at - len(index), len(index), len(self.keys), self.tokens, self.width, bloom.k, MAGIC))
        self.stream.close()


class ShardReader:
    """Reads a shard by byte ranges."""

    def __init__(self, source):
        self.read_at = source.read_at
        bloom_at, bloom_n, index_at, index_n, self.entries, self.tokens, self.width, k, magic = FOOTER.unpack(self.read_at(source.size - FOOTER.size, FOOTER.size))
        if magic != MAGIC:
            raise ValueError("not a token shard")
        self.dtype = np.dtype(f"<u{self.width}")
        self._bloom, self._index = (bloom_at, bloom_n, k), (index_at, index_n)
        raw, at = self.read_at(index_at, index_n), 0
        self.first, self.blocks = [], []
        while at < len(raw):
            n, start, length = struct.unpack_from("<BQI", raw, at)
            self.first.append(raw[at + 13 : at + 13 + n])
            self.blocks.append((start, length))
            at += 13 + n

    def block(self, i: int) -> Iterator[tuple[bytes, int, np.ndarray]]:
        """(key, ids before it in the shard, ids) of a block's entries."""
        data = self.read_at(*self.blocks[i])
        raw = zstandard.ZstdDecompressor().decompress(data[4:])
        if zlib.crc32(raw) != struct.unpack_from("<I", data)[0]:
            raise ValueError("block CRC mismatch")
        at, key = 0, b""
        while at < len(raw):
            shared, own, start, n = struct.unpack_from("<BBQI", raw, at)
            at += 14
            key = key[:shared] + raw[at : at + own]
            at += own
            yield key, start, np.frombuffer(raw, self.dtype, n, at)
            at += n * self.width

    def __iter__(self) -> Iterator[tuple[bytes, int, np.ndarray]]:
        for i in range(len(self.blocks)):
            yield from self.block(i)

    def get(self, doc_id: int | None) -> list[np.ndarray]:
        """The ids of all entries of a document id: Bloom filter, bisection, block."""
        key = key_of(doc_id)
        at, n, k = self._bloom
        if key not in Bloom(bytearray(self.read_at(at, n)), k):
            return []
        found = []
        for i in range(max(0, bisect.bisect_left(self.first, key) - 1), len(self.first)):
            if self.first[i] > key:
                break
            found += [ids.copy() for own, _, ids in self.block(i) if own == key]
        return found


#: Texts of these characters only split into the same pieces by a cheap pattern as by the tokenizer's own normaliser and pre-tokenizer; others go to it whole.
_PLAIN = re.compile(r"[\t\n\r\x20-\x7e¡-©«-±´¶-¸»¿-ÿ]*\Z")
_PIECE = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[a-zß-öø-ÿ]+|[0-9]|[^\sa-z0-9ß-öø-ÿ]+")


class PieceEncoder:
    """Whole texts to packed ids with the tokenizers library.

    The vocabulary splits a text into pieces that are encoded independently, so each
    distinct piece is encoded once by the library and remembered, the last ``limit``
    to twice ``limit`` of them.
    """

    def __init__(self, path: str, limit: int = 200_000):
        from tokenizers import Tokenizer

        self.tokenizer, self.limit = Tokenizer.from_file(path), limit
        self.width = 2 if self.tokenizer.get_vocab_size(with_added_tokens=True) <= 1 << 16 else 4
        self.dtype = np.dtype(f"<u{self.width}")
        self.known: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}
        added = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.special = re.compile("|".join(map(re.escape, added))) if added else None
        vocabulary = self.tokenizer.get_vocab(with_added_tokens=True)
        self.ends = np.zeros(max(vocabulary.values()) + 1, bool)
        self.ends[[i for t, i in vocabulary.items() if t.endswith("</w>")]] = True
        probe = "It's 12 o'clock, ÉTÉ naïve Straße; we'll--see?! x\n\ty’s".replace("’", "'")
        self.by_piece = self._by_piece([probe]) == self._whole([probe])

    def _whole(self, texts: list[str]) -> list[bytes]:
        return [np.array(e.ids, self.dtype).tobytes() for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _encode_pieces(self, pieces: list[str]) -> Iterator[bytes]:
        """Ids of each piece: many at a time, cut after the tokens that end a word."""
        for i in range(0, len(pieces), 2000):
            part = pieces[i : i + 2000]
            (data,) = self._whole([" ".join(part)])
            cuts = (np.flatnonzero(self.ends[np.frombuffer(data, self.dtype)]) + 1) * self.width
            if len(cuts) == len(part):
                cuts = [0, *cuts.tolist()]
                yield from (data[a:b] for a, b in zip(cuts, cuts[1:], strict=False))
            else:
                yield from self._whole(part)

    def _by_piece(self, texts: list[str]) -> list[bytes]:
        split, known = [_PIECE.findall(t.lower()) for t in texts], self.known
        new = set().union(*split).difference(known)
        if new:
            if len(known) > self.limit:
                self.older, known = known, {}
                self.known = known
                new = set().union(*split)
            older = self.older
            if older:
                again = {p: older[p] for p in new if p in older}
                known.update(again)
                new = new.difference(again)
            new = list(new)
            known.update(zip(new, self._encode_pieces(new), strict=True))
        return [b"".join([known[p] for p in pieces]) for pieces in split]

    def encode_many(self, texts: list[str]) -> list[bytes]:
        out: list[bytes] = [b""] * len(texts)
        plain = [i for i, t in enumerate(texts) if self.by_piece and _PLAIN.match(t) and not (self.special and self.special.search(t))]
        for i, ids in zip(plain, self._by_piece([texts[i] for i in plain]) if plain else [], strict=True):
            out[i] = ids
        rest = sorted(set(range(len(texts))).difference(plain))
        for i, ids in zip(rest, self._whole([texts[i] for i in rest]) if rest else [], strict=True):
            out[i] = ids
        return out

    def encode(self, text: str) -> bytes:
        return self.encode_many([text])[0]


_ENCODERS: dict[str, PieceEncoder] = {}


def encoder(path: str) -> PieceEncoder:
    """One encoder for each worker process."""
    import os

    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    if path not in _ENCODERS:
        _ENCODERS[path] = PieceEncoder(path)
    return _ENCODERS[path]


def write_shards(documents: DataFrame, tokenizer: str, end_id: int, block_bytes: int = 1 << 16, folder: str | None = None) -> DataFrame:
    """Writes a shard for each range; returns the written manifest
    ``path, shard, n_docs, n_tokens, start`` (start: ids in all shards before)."""
    spark = documents.sparkSession
    ship_package(spark)
    folder = folder or new_shared_path(spark, "shards")
    ranged = documents.select(F.col("doc_id").cast("bigint"), "text", F.xxhash64("text").alias("tie")).repartitionByRange("doc_id", "tie").sortWithinPartitions("doc_id", "tie").select(F.spark_partition_id().alias("shard"), "doc_id", "text")

    def put(writer: ShardWriter, coder: PieceEncoder, ids_of: list[int | None], texts: list[str]) -> None:
        end = np.array([end_id], coder.dtype).tobytes()
        for doc_id, ids in zip(ids_of, coder.encode_many(texts), strict=True):
            writer.add(key_of(doc_id), ids + end)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder, writer = encoder(tokenizer), None
        for b in batches:
            if writer is None and len(b):
                shard, path = b["shard"][0].as_py(), f"{folder}/{uuid.uuid4().hex}.sst"
                writer = ShardWriter(open_store(folder).create(path), coder.width, block_bytes)
            ids_of, texts, held = [], [], 0
            for doc_id, text in zip(b["doc_id"].to_pylist(), b["text"], strict=True):
                ids_of.append(doc_id), texts.append(text.as_py() or "")
                held += len(texts[-1])
                if held > 1 << 18:
                    put(writer, coder, ids_of, texts)
                    ids_of, texts, held = [], [], 0
            put(writer, coder, ids_of, texts)
        if writer is not None:
            writer.close()
            yield pa.RecordBatch.from_arrays([pa.array([path]), pa.array([shard], pa.int32()), pa.array([len(writer.keys)], pa.int64()), pa.array([writer.tokens], pa.int64())], ["path", "shard", "n_docs", "n_tokens"])

    manifest = written(ranged.mapInArrow(tidy(run), "path string, shard int, n_docs bigint, n_tokens bigint"), "shard-manifest")
    before = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)  # one row for each shard
    return manifest.withColumn("start", F.coalesce(F.sum("n_tokens").over(before), F.lit(0)))


def read_shards(manifest: DataFrame, with_ids: bool = False) -> DataFrame:
    """``doc_id, start, n_tokens, ids_crc32`` (and ``ids``) of all entries, from the files."""
    ship_package(manifest.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def out(rows):
            columns = list(zip(*rows, strict=True))
            arrays = [pa.array(c, k) for c, k in zip(columns, (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int64())), strict=False)]
            return pa.RecordBatch.from_arrays(arrays, ["doc_id", "start", "n_tokens", "ids_crc32", "ids"][: len(arrays)])

        for b in batches:
            for path, base in zip(b["path"].to_pylist(), b["start"].to_pylist(), strict=True):
                with open_store(path).reader(path) as source:
                    rows, held = [], 0
                    for key, start, ids in ShardReader(source):
                        rows.append((id_of(key), base + start, len(ids), zlib.crc32(ids.astype("<u4").tobytes()), *([ids] if with_ids else [])))
                        held += len(ids)
                        if len(rows) >= 4096 or held >= 1 << 20 and with_ids:
                            yield out(rows)
                            rows, held = [], 0
                    if rows:
                        yield out(rows)

    ddl = "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint" + ", ids array<bigint>" * with_ids
    return manifest.select("path", "start").repartition(spread(manifest)).mapInArrow(tidy(run), ddl)
