"""Token ids in sorted-string-table shards, keyed by document.

A shard is one file. Its records, each followed by one newline byte, are

    data blocks      entries of ascending keys; a key shares a prefix with the one before it, except at
                     restarts, where it is whole; the value is the document's ids; offsets of restarts
                     and their number close the block, then a CRC-32 of what stands before it
    sparse index     last key, offset and length of each data block, then its CRC-32
    Bloom filter     bits over the keys, then its CRC-32
    footer           fixed size: places of index and filter, documents, tokens, id width, first magic

so a reader goes from the footer to the index, asks the filter, finds the block by binary search in
the index and the key by binary search over the block's restarts.

Documents are dealt by ranges of doc_id (and of a hash within one), so shard order is key order. Files are written by Spark's own
text writer, record by record, and so by its commit protocol: a lost task leaves nothing behind. They
are read whole as binary files; shards are sized (``SHARD_MB`` of text) so that one fits a task.

Edge cases: null doc_ids come first; null and empty texts hold the end id alone; rows that repeat a
doc_id are all stored, in the order of a hash of their texts; an empty table makes no rows.
"""

from __future__ import annotations

import json
import re
import struct
import zlib
from bisect import bisect_left

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import bounded, parts_for, pick, resident, scratch, stored, trim
from .tokencount import byte_letters

VOCABULARY = "byte_bpe_50k.json"
END_ID = 2
SHARD_MB = 32
BLOCK_BYTES, RESTART = 64 << 10, 16
BLOOM_BITS, BLOOM_HASHES = 10, 7
#: Units of text whose ids a worker remembers.
MEMO = 1_500_000
#: Shards up to this number have their offsets broadcast.
SHARDS_BROADCAST = 500_000
FOOTER = struct.Struct("<QQQQQQB7s")
MAGIC = b"SSTDOC1"
_GAP = re.compile(r"(?<=\S) (?=\S)")
_LATIN = "A-Za-z\\u00aa\\u00b5\\u00ba\\u00c0-\\u00d6\\u00d8-\\u00f6\\u00f8-\\u024f"
#: Texts with these are cut at spaces only: other scripts, odd or doubled white space, stops that follow another sign.
_ODD = bytes([*range(9), 9, *range(11, 32), 0xC2, *range(0xC9, 0x100)])  # bytes of UTF-8 outside plain Latin text
_GLUED = re.compile(f"[.,](?<![{_LATIN}0-9][.,])")
_DOUBLED = ("  ", "\n\n", " \n", "\n ")
#: Characters encoded at a time.
GROUP = 4_000_000


class Units:
    """Ids of units of text. Units lie in a column, their ids in one pool, so that a million take some tens of MB."""

    def __init__(self, kind: np.dtype):
        self.units, self.pool = pa.array([], pa.large_string()), np.zeros(0, kind)
        self.first, self.size = np.zeros(0, np.int64), np.zeros(0, np.int32)

    def places(self, units: pa.Array) -> np.ndarray:
        """Where each unit stands; -1 if it doesn't."""
        return pc.fill_null(pc.index_in(units, self.units), -1).to_numpy().astype(np.int64)

    def add(self, units: pa.Array, ids: np.ndarray, size: np.ndarray) -> None:
        self.first = np.concatenate([self.first, len(self.pool) + np.cumsum(size) - size])
        self.size, self.pool = np.concatenate([self.size, size.astype(np.int32)]), np.concatenate([self.pool, ids])
        self.units = pa.concat_arrays([self.units, units])

    def ids(self, places: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """All ids of these places in turn, and where each place's end."""
        n = self.size[places]
        ends = np.cumsum(n, dtype=np.int64)
        return self.pool[np.repeat(self.first[places] - ends + n, n) + np.arange(ends[-1] if len(ends) else 0)], ends


class Encoder:
    """Ids of whole texts by the tokenizers library, unit by unit.

    Byte-level vocabularies always begin a new piece at a single space between two non-space
    characters. In Latin text without doubled white space they also do before a full stop or comma
    that follows a letter or digit, and on both sides of a line end; such units recur far more often.
    Units of a group of texts are told apart in one columnar pass and remembered, up to ``MEMO``; a new
    unit goes through the library, words of letters straight to its merge model, since each is one piece.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        self.width = 2 if self.tok.get_vocab_size() <= 1 << 16 else 4
        self.kind = np.dtype("<u2" if self.width == 2 else "<u4")
        self.special = [t.content for t in self.tok.get_added_tokens_decoder().values()]
        spec = json.loads(self.tok.to_str())
        self.byte_level = spec["pre_tokenizer"]["type"] == "ByteLevel" and not spec["pre_tokenizer"]["add_prefix_space"] and not spec["normalizer"]
        self.letters = dict(enumerate(byte_letters()))
        self.known = Units(self.kind)

    def _marked(self, text: str) -> str | None:
        """The text with a zero character wherever a unit begins; None if that isn't known to be right."""
        raw = text.encode()
        if len(raw.translate(None, _ODD)) < len(raw) or any(x in text for x in (*_DOUBLED, *self.special)) or _GLUED.search(text):
            return None
        return text.replace(" ", "\0 ").replace(",", "\0,").replace(".", "\0.").replace("\n", "\0\n\0")

    def _plain(self, lines: list[str]) -> list[list[int]]:
        return [e.ids for e in self.tok.encode_batch_fast(lines, add_special_tokens=False)] if lines else []

    def _learn(self, units: pa.Array) -> None:
        letters, merge, flat, size, other = self.letters, self.tok.model.tokenize, [], [], []
        texts = units.to_pylist()
        for i, u in enumerate(texts):
            word = u[1:] if u[:1] == " " else u
            if word.isalpha() and len(u) < 64:
                got = merge("Ġ" + word if word is not u else u) if u.isascii() else merge(u.encode().decode("latin-1").translate(letters))
                flat += [t.id for t in got]
                size.append(len(got))
            else:
                other.append(i)
                size.append(0)
        if other:
            rest, each = iter(self._plain([texts[i] for i in other])), []
            size, at = np.array(size, np.int64), np.concatenate([[0], np.cumsum(size)])
            for i, a, b in zip(other, [0, *at[other].tolist()], [*at[other].tolist(), len(flat)]):
                own = next(rest)
                each += [flat[a:b], own]
                size[i] = len(own)
            each.append(flat[at[other[-1]] :])
            flat = [x for part in each for x in part]
        self.known.add(units, np.array(flat, self.kind), np.array(size, np.int64))

    def _places(self, units: pa.Array) -> np.ndarray:
        """Places of the units, all of them remembered from here on."""
        if len(self.known.units) > MEMO:
            self.known = Units(self.kind)
        found = self.known.places(units)
        if (new := found < 0).any():
            n = len(self.known.units)
            self._learn(units.filter(pa.array(new)))
            found[new] = np.arange(n, len(self.known.units))
        return found

    def _ids(self, units: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        coded = units.dictionary_encode()
        return self.known.ids(self._places(coded.dictionary)[coded.indices.to_numpy()])

    def encode(self, texts: list[str | None]) -> list[bytes]:
        """Each text's ids as little-endian integers of ``width`` bytes. Long texts are taken in parts."""
        out, marked, owner, size = [[] for _ in texts], [], [], 0
        for i, text in enumerate(texts):
            at = 0
            while text and at < len(text):
                m = _GAP.search(text, at + GROUP) if len(text) - at > GROUP else None
                stop = m.start() if m else len(text)
                part, at = text[at:stop], stop
                if not self.byte_level:
                    out[i].append(np.array(self._plain([part])[0], self.kind).tobytes())
                elif (line := self._marked(part)) is None:
                    head, *rest = _GAP.split(part)
                    out[i].append(self._ids(pa.array([head, *(" " + x for x in rest)], pa.large_string()))[0].tobytes())
                else:
                    if size >= GROUP or (out[i] and owner[-1:] != [i]):
                        self._flush(marked, owner, out)
                        marked, owner, size = [], [], 0
                    marked.append(line), owner.append(i)
                    size += len(part)
                    continue
                self._flush(marked, owner, out) if owner[-1:] == [i] else None
                if owner[-1:] == [i]:
                    marked, owner, size = [], [], 0
        self._flush(marked, owner, out)
        return [x[0] if len(x) == 1 else b"".join(x) for x in out]

    def _flush(self, marked: list[str], owner: list[int], out: list[list[bytes]]) -> None:
        if not marked:
            return
        units = np.cumsum([x.count("\0") + 1 for x in marked]) - 1
        every, ends = self._ids(pc.split_pattern(pa.array(["\0".join(marked)], pa.large_string()), "\0").flatten())
        marked.clear()
        cut = [0, *ends[units].tolist()]
        for i, a, b in zip(owner, cut, cut[1:]):
            out[i].append(every[a:b].tobytes())
        del ends, every
        pa.default_memory_pool().release_unused()
        trim()


def encoder(name: str) -> Encoder:
    """One encoder for each worker process and vocabulary; name: of a public vocabulary file, or a path."""
    import os

    from gapline import _tokenizer_assets

    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    return resident(("encoder", name), lambda: Encoder(name if "/" in name else _tokenizer_assets.path(name)))


def key_bytes(doc_id) -> bytes:
    """Bytes that sort as the ids do, null first."""
    if doc_id is None:
        return b"\x00"
    if isinstance(doc_id, int):
        return b"\x01" + struct.pack(">Q", doc_id + (1 << 63))
    return b"\x02" + str(doc_id).encode()


def key_value(key: bytes):
    return None if key[0] == 0 else struct.unpack(">Q", key[1:])[0] - (1 << 63) if key[0] == 1 else key[1:].decode()


def _varint(n: int) -> bytes:
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    out.append(n)
    return bytes(out)


def _read_varint(b, at: int) -> tuple[int, int]:
    n = shift = 0
    while True:
        x = b[at]
        at += 1
        n |= (x & 127) << shift
        if x < 128:
            return n, at
        shift += 7


def _sealed(b: bytes) -> bytes:
    return b + struct.pack("<I", zlib.crc32(b))


def _opened(b) -> memoryview:
    body = memoryview(b)[:-4]
    if zlib.crc32(body) != struct.unpack("<I", b[-4:])[0]:
        raise ValueError("a record's checksum is wrong")
    return body


class Writer:
    """Takes entries in key order; gives the records of the file, one by one."""

    def __init__(self, width: int):
        self.width, self.at, self.docs, self.tokens = width, 0, 0, 0
        self.index: list[tuple[bytes, int, int]] = []
        self.hashes: list[int] = []
        self._fresh()

    def _fresh(self):
        self.buf, self.restarts, self.n, self.prev = bytearray(), [], 0, b""

    def _record(self, b: bytes) -> bytes:
        self.at += len(b) + 1
        return b

    def add(self, key: bytes, value: bytes):
        """A full block if one is ready, else None."""
        shared = 0
        if self.n % RESTART == 0:
            self.restarts.append(len(self.buf))
        else:
            while shared < min(len(key), len(self.prev)) and key[shared] == self.prev[shared]:
                shared += 1
        self.buf += _varint(shared) + _varint(len(key) - shared) + _varint(len(value)) + key[shared:] + value
        self.prev, self.n = key, self.n + 1
        self.docs, self.tokens = self.docs + 1, self.tokens + len(value) // self.width
        self.hashes.append(xxhash.xxh64_intdigest(key))
        return self.flush() if len(self.buf) >= BLOCK_BYTES else None

    def flush(self):
        if not self.n:
            return None
        body = bytes(self.buf) + struct.pack(f"<{len(self.restarts)}I", *self.restarts) + struct.pack("<I", len(self.restarts))
        block, at = _sealed(body), self.at
        self.index.append((self.prev, at, len(block)))
        self._fresh()
        return self._record(block)

    def close(self):
        """The records after the last block."""
        index = _sealed(b"".join(_varint(len(k)) + k + struct.pack("<QI", a, n) for k, a, n in self.index))
        index_at = self.at
        yield self._record(index)
        bits = np.zeros(max(64, (BLOOM_BITS * self.docs + 7) // 8 * 8), bool)
        h = np.array(self.hashes, np.uint64)
        low, high = h & np.uint64(0xFFFFFFFF), h >> np.uint64(32) | np.uint64(1)
        for k in range(BLOOM_HASHES):
            bits[(low + np.uint64(k) * high) % np.uint64(len(bits))] = True
        bloom = _sealed(np.packbits(bits).tobytes())
        bloom_at = self.at
        yield self._record(bloom)
        yield self._record(FOOTER.pack(index_at, len(index), bloom_at, len(bloom), self.docs, self.tokens, self.width, MAGIC))


class Reader:
    """A shard's content."""

    def __init__(self, content: bytes):
        self.content = content
        at, n, b_at, b_n, self.docs, self.tokens, self.width, magic = FOOTER.unpack(content[-FOOTER.size - 1 : -1])
        if magic != MAGIC:
            raise ValueError("not a shard of this format")
        self.bloom = np.frombuffer(_opened(content[b_at : b_at + b_n]), np.uint8)
        self.keys, self.places = [], []
        index, p = _opened(content[at : at + n]), 0
        while p < len(index):
            k, p = _read_varint(index, p)
            self.keys.append(bytes(index[p : p + k]))
            self.places.append(struct.unpack_from("<QI", index, p + k))
            p += k + 12

    def _block(self, i: int) -> tuple[memoryview, list[int]]:
        at, n = self.places[i]
        body = _opened(self.content[at : at + n])
        k = struct.unpack("<I", body[-4:])[0]
        return body[: len(body) - 4 - 4 * k], list(struct.unpack(f"<{k}I", body[len(body) - 4 - 4 * k : -4]))

    @staticmethod
    def _entries(data: memoryview, at: int = 0):
        key = b""
        while at < len(data):
            shared, at = _read_varint(data, at)
            own, at = _read_varint(data, at)
            size, at = _read_varint(data, at)
            key = key[:shared] + bytes(data[at : at + own])
            yield key, data[at + own : at + own + size]
            at += own + size

    def __iter__(self):
        for i in range(len(self.places)):
            yield from self._entries(self._block(i)[0])

    def may_hold(self, key: bytes) -> bool:
        h, m = xxhash.xxh64_intdigest(key), len(self.bloom) * 8
        low, high = h & 0xFFFFFFFF, h >> 32 | 1
        return all(self.bloom[(b := (low + k * high) % (1 << 64) % m) >> 3] >> (7 - (b & 7)) & 1 for k in range(BLOOM_HASHES))

    def get(self, doc_id) -> list[np.ndarray]:
        """Ids of every document stored under this key."""
        key, found = key_bytes(doc_id), []
        if not self.may_hold(key):
            return found
        kind = "<u2" if self.width == 2 else "<u4"
        for i in range(bisect_left(self.keys, key), len(self.keys)):
            data, restarts = self._block(i)
            lo, hi = 0, len(restarts) - 1
            while lo < hi:  # the last restart whose key is below
                mid = (lo + hi + 1) // 2
                lo, hi = (mid, hi) if next(self._entries(data, restarts[mid]))[0] < key else (lo, mid - 1)
            for k, value in self._entries(data, restarts[lo]):
                if k > key:
                    return found
                if k == key:
                    found.append(np.frombuffer(value, kind))
        return found


def _shard_writer(vocabulary: str, end_id: int):
    def write(batches):
        enc = encoder(vocabulary)
        out, end = Writer(enc.width), np.array([end_id], enc.kind).tobytes()
        for batch in batches:
            ids, texts, held, size = batch.column(0), batch.column(1), [], 0
            for i in range(batch.num_rows):
                held.append(texts[i].as_py())
                size += len(held[-1] or "")
                if size >= GROUP or i == batch.num_rows - 1:
                    for k, value in enumerate(enc.encode(held), i + 1 - len(held)):
                        if block := out.add(key_bytes(ids[k].as_py()), value + end):
                            yield pa.RecordBatch.from_arrays([pa.array([block], pa.binary())], ["record"])
                    held, size = [], 0
            del ids, texts
        trim()
        if out.docs:
            for record in filter(None, [out.flush(), *out.close()]):
                yield pa.RecordBatch.from_arrays([pa.array([record], pa.binary())], ["record"])

    return write


def write_shards(docs: DataFrame, path: str, vocabulary: str = VOCABULARY, end_id: int = END_ID) -> str:
    """Encode every document and write the shards to a folder."""
    rows = pick(docs, "doc_id", "text")
    # rows that share a doc_id are told apart by a hash and a number, so that a hot one is spread over shards
    order = ["doc_id", F.xxhash64("text").alias("spread"), F.monotonically_increasing_id().alias("row")]
    rows = rows.select(order[0], "text", *order[1:]).repartitionByRange(parts_for(rows, SHARD_MB), "doc_id", "spread", "row")
    records = rows.sortWithinPartitions("doc_id", "spread", "row").select("doc_id", "text").mapInArrow(_shard_writer(vocabulary, end_id), "record binary")
    records.select(F.col("record").cast("string").alias("value")).write.option("lineSep", "\n").text(path)
    return path


def _shard_reader(kind: str):
    def read(batches):
        for batch in batches:
            for path, content in zip(batch.column(0), batch.column(1), strict=True):
                shard = content.as_py()
                if not shard:
                    continue
                shard = Reader(shard)
                cols: list[list] = [[], [], [], []]
                done, unit = 0, "<u2" if shard.width == 2 else "<u4"
                first = None
                for key, value in shard:
                    first = first or key
                    n = len(value) // shard.width
                    wide = np.frombuffer(value, unit).astype("<u4")
                    for c, v in zip(cols, (key_value(key), done, n, zlib.crc32(wide)), strict=True):
                        c.append(v)
                    done += n
                name, key = path.as_py(), first.hex()
                kinds = (pa.int64() if kind in ("bigint", "int", "smallint", "tinyint") else pa.string(), pa.int64(), pa.int64(), pa.int64())
                yield pa.RecordBatch.from_arrays([pa.array([name] * len(cols[0])), pa.array([key] * len(cols[0])), *(pa.array(c, k) for c, k in zip(cols, kinds, strict=True))], ["shard", "first_key", "doc_id", "inside", "n_tokens", "ids_crc32"])

    return read


def read_shards(spark, path: str, kind: str = "bigint") -> DataFrame:
    """shard, first_key, doc_id, inside (ids before it in its shard), n_tokens, ids_crc32, from the files alone."""
    held = "bigint" if kind in ("bigint", "int", "smallint", "tinyint") else "string"
    files = spark.read.format("binaryFile").load(path).select("path", "content")
    return files.mapInArrow(_shard_reader(kind), f"shard string, first_key string, doc_id {held}, inside bigint, n_tokens bigint, ids_crc32 bigint")


def stream_positions(entries: DataFrame) -> DataFrame:
    """Adds start: ids of all documents before this one. The running sum is over one row per shard."""
    entries = stored(entries, "entries")
    ahead = Window.orderBy("first_key", "shard").rowsBetween(Window.unboundedPreceding, -1)
    shards = entries.groupBy("shard", "first_key").agg(F.sum("n_tokens").alias("n"))
    shards = shards.select(F.col("shard").alias("of"), F.coalesce(F.sum("n").over(ahead), F.lit(0)).alias("before"))
    joined = entries.join(bounded(stored(shards, "shard-starts"), SHARDS_BROADCAST), F.col("shard") == F.col("of"))
    return joined.select("doc_id", (F.col("before") + F.col("inside")).alias("start"), "n_tokens", "ids_crc32")


def token_table(docs: DataFrame, vocabulary: str = VOCABULARY, end_id: int = END_ID) -> DataFrame:
    """Write the shards to the shared folder, read them back: doc_id, start, n_tokens, ids_crc32."""
    spark, kind = docs.sparkSession, docs.schema["doc_id"].dataType.simpleString()
    path = write_shards(docs, scratch(spark, "token-shards"), vocabulary, end_id)
    return stream_positions(read_shards(spark, path, kind))


def op3_token_store(spark, sf_dir):
    return token_table(spark.read.parquet(f"{sf_dir}/documents.parquet"))
