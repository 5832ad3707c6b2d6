"""Token-id shards as sorted string tables.

A shard file holds documents in ascending order of identifier. Keys are 9 bytes (null flag, then the identifier as a
big-endian number that sorts like the signed one) and are stored without the bytes they share with the key before, except
at restart points; entries are packed into blocks of about ``BLOCK_BYTES``. After the blocks come a Bloom filter over the
keys and a sparse index with each block's last key and place; a fixed-size footer closes the file. A lookup reads the
footer, asks the filter, finds the block by binary search in the index and searches the block's restart points.

    block   entries, restart offsets (uint32 each), number of restarts (uint32), crc32 of all before (uint32)
    entry   shared key bytes, other key bytes, value bytes (varints), other key, value
    filter  number of probes (uint32), bits
    index   entries like a block's: last key -> offset, size, rows of a block (uint64, uint32, uint32)
    footer  offsets and sizes of filter and index, rows, tokens (uint64 each), bytes of a token (uint32), magic (8 bytes)
"""

from __future__ import annotations

import bisect
import hashlib
import json
import re
import struct
import zlib
from collections.abc import Iterator
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import materialise, put_whole, scratch_path, spread, worker_state

MAGIC = b"PATMSST1"
BLOCK_BYTES = 32 * 1024
RESTART_EVERY = 16
BITS_PER_KEY = 10
#: A file is closed after this many bytes of values, and read back whole by one task.
FILE_BYTES = 16 * 1024 * 1024
FOOTER = "<QQQQQQI8s"
PLACE = "<QII"
END_ID = 2
#: Distinct pieces whose ids a worker remembers.
MOST_PIECES = 600_000
#: Characters of a piece that is remembered, at most: with MOST_PIECES the bound of what is remembered.
LONG_PIECE = 64


def key_of(ident: int | None) -> bytes:
    return b"\0" * 9 if ident is None else b"\1" + struct.pack(">Q", ident + (1 << 63))


def ident_of(key: bytes) -> int | None:
    return None if key[0] == 0 else struct.unpack(">Q", key[1:])[0] - (1 << 63)


def _varint(n: int) -> bytes:
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    out.append(n)
    return bytes(out)


def _read_varint(data: bytes, at: int) -> tuple[int, int]:
    n = shift = 0
    while True:
        b = data[at]
        at += 1
        n |= (b & 127) << shift
        if b < 128:
            return n, at
        shift += 7


class _Block:
    def __init__(self):
        self.body, self.restarts, self.rows, self.last = bytearray(), [], 0, b""

    def add(self, key: bytes, value: bytes) -> None:
        shared = 0
        if self.rows % RESTART_EVERY == 0:
            self.restarts.append(len(self.body))
        else:
            while shared < len(key) and shared < len(self.last) and key[shared] == self.last[shared]:
                shared += 1
        self.body += _varint(shared) + _varint(len(key) - shared) + _varint(len(value)) + key[shared:] + value
        self.last, self.rows = key, self.rows + 1

    def close(self) -> bytes:
        data = bytes(self.body) + struct.pack(f"<{len(self.restarts)}II", *self.restarts, len(self.restarts))
        return data + struct.pack("<I", zlib.crc32(data))


def _entries(data: bytes, at: int = 0, end: int | None = None) -> Iterator[tuple[bytes, bytes]]:
    key = b""
    end = _body_end(data) if end is None else end
    while at < end:
        shared, at = _read_varint(data, at)
        other, at = _read_varint(data, at)
        size, at = _read_varint(data, at)
        key = key[:shared] + data[at : at + other]
        at += other
        yield key, data[at : at + size]
        at += size


def _checked(block: bytes) -> bytes:
    if zlib.crc32(block[:-4]) != struct.unpack("<I", block[-4:])[0]:
        raise ValueError("a block's checksum doesn't match")
    return block


def _restarts(block: bytes) -> tuple[int, ...]:
    (n,) = struct.unpack_from("<I", block, len(block) - 8)
    return struct.unpack_from(f"<{n}I", block, len(block) - 8 - 4 * n)


def _body_end(block: bytes) -> int:
    return len(block) - 8 - 4 * struct.unpack_from("<I", block, len(block) - 8)[0]


def _probes(key: bytes, n: int, bits: int) -> list[int]:
    a, b = struct.unpack("<QQ", hashlib.blake2b(key, digest_size=16).digest())
    return [(a + i * b) % bits for i in range(n)]


class TableWriter:
    """Builds one file from entries in ascending key order; equal keys may follow each other."""

    def __init__(self, token_bytes: int):
        self.token_bytes, self.parts, self.at = token_bytes, [], 0
        self.block, self.index, self.keys = _Block(), _Block(), []
        self.rows = self.tokens = self.held = 0

    def add(self, key: bytes, value: bytes) -> None:
        if self.keys and key < self.keys[-1]:
            raise ValueError("keys must ascend")
        self.block.add(key, value)
        self.keys.append(key)
        self.rows, self.tokens, self.held = self.rows + 1, self.tokens + len(value) // self.token_bytes, self.held + len(value)
        if len(self.block.body) >= BLOCK_BYTES:
            self._flush()

    def _flush(self) -> None:
        if self.block.rows:
            data = self.block.close()
            self.index.add(self.block.last, struct.pack(PLACE, self.at, len(data), self.block.rows))
            self.parts.append(data)
            self.at += len(data)
            self.block = _Block()

    def close(self) -> list[bytes]:
        self._flush()
        bits = max(64, BITS_PER_KEY * len(self.keys) + 7 & ~7)
        probes = 7
        field = np.zeros(bits, np.uint8)
        for key in self.keys:
            field[_probes(key, probes, bits)] = 1
        bloom = struct.pack("<I", probes) + np.packbits(field, bitorder="little").tobytes()
        index = self.index.close()
        foot = struct.pack(FOOTER, self.at, len(bloom), self.at + len(bloom), len(index), self.rows, self.tokens, self.token_bytes, MAGIC)
        return [*self.parts, bloom, index, foot]


class TableReader:
    """Reads a file through ``read(offset, size)`` and its total size, so a lookup moves four small ranges."""

    def __init__(self, read, size: int):
        self.read = read
        self.bloom_at, self.bloom_size, index_at, index_size, self.rows, self.tokens, self.token_bytes, magic = struct.unpack(FOOTER, read(size - struct.calcsize(FOOTER), struct.calcsize(FOOTER)))
        if magic != MAGIC:
            raise ValueError("not a table")
        self.bloom = read(self.bloom_at, self.bloom_size)
        index = list(_entries(_checked(read(index_at, index_size))))
        self.last_keys, self.places = [k for k, _ in index], [struct.unpack(PLACE, v) for _, v in index]

    @classmethod
    def of(cls, data: bytes) -> TableReader:
        return cls(lambda at, size: data[at : at + size], len(data))

    def may_hold(self, ident: int | None) -> bool:
        (probes,) = struct.unpack_from("<I", self.bloom)
        return all(self.bloom[4 + (p >> 3)] >> (p & 7) & 1 for p in _probes(key_of(ident), probes, 8 * (len(self.bloom) - 4)))

    def ids(self, value: bytes) -> np.ndarray:
        return np.frombuffer(value, "<u2" if self.token_bytes == 2 else "<u4")

    def get(self, ident: int | None) -> np.ndarray | None:
        """Token ids of a document (of the first one under a repeated identifier), or None."""
        if not self.may_hold(ident):
            return None
        key = key_of(ident)
        i = bisect.bisect_left(self.last_keys, key)
        if i == len(self.last_keys):
            return None
        at, size, _ = self.places[i]
        block = _checked(self.read(at, size))
        starts = _restarts(block)
        first = bisect.bisect_left(starts, key, key=lambda s: next(_entries(block, s))[0])
        for found, value in _entries(block, starts[max(0, first - 1)]):
            if found == key:
                return self.ids(value)
            if found > key:
                return None
        return None

    def scan(self) -> Iterator[tuple[int | None, np.ndarray]]:
        for at, size, _ in self.places:
            for key, value in _entries(_checked(self.read(at, size))):
                yield ident_of(key), self.ids(value)


#: White space to str.split(), but not to the tokenizer: texts that hold one go to the library whole.
_SEPARATORS = re.compile("[\x1c-\x1f]")
#: Texts of these characters alone change by lowering letters only, and part as _PART says.
_UNUSUAL = re.compile(r"[^\t-\r -~\xc0-\xd6\xd8-\xf6\xf8-\xff]|<\|")
_PART = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[a-z\xdf-\xf6\xf8-\xff]+|[0-9]|[^a-z\xdf-\xf6\xf8-\xff0-9\s]+")


#: The rules of the tokenizers whose pieces are known here; other tokenizers encode whole texts. Fixed values.
PARTED = {
    "truncation": None,
    "padding": None,
    "normalizer": {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": "\\s+"}, "content": " "}, {"type": "Lowercase"}]},
    "pre_tokenizer": {"type": "Sequence", "pretokenizers": [{"type": "Split", "pattern": {"Regex": "'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"}, "behavior": "Removed", "invert": True}, {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False}]},
    "post_processor": None,
    "model": {"type": "BPE", "dropout": None, "unk_token": None, "continuing_subword_prefix": None, "end_of_word_suffix": "</w>", "fuse_unk": False, "byte_fallback": False, "ignore_merges": False},
}

#: Letters that stand for bytes in a byte-level vocabulary: printable ones for themselves, the others from 256 on.
_SHOWN = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
_BYTE_LETTERS = {b: 256 + i for i, b in enumerate(x for x in range(256) if x not in _SHOWN)}


class _Remembered(dict):
    """Ids by piece, asked for when first met; long pieces aren't kept, and all are forgotten when there are too many."""

    def __init__(self, ask):
        super().__init__()
        self.ask = ask

    def __missing__(self, piece: str) -> bytes:
        found = self.ask(piece)
        if len(piece) <= LONG_PIECE:
            if len(self) > MOST_PIECES:
                self.clear()
            self[piece] = found
        return found


def parts_as_told(description: dict) -> bool:
    """Whether a tokenizer file parts texts in the way that PieceEncoder knows: its normaliser, pre-tokenizer and kind of
    model are those of PARTED, and nothing else changes ids."""
    model = {k: v for k, v in description["model"].items() if k not in ("vocab", "merges")}
    added = all(not t["normalized"] and not t["lstrip"] and not t["rstrip"] and t["content"].startswith("<|") for t in description["added_tokens"])
    return added and {"normalizer": description["normalizer"], "pre_tokenizer": description["pre_tokenizer"], "model": model, **{k: description[k] for k in ("truncation", "padding", "post_processor")}} == PARTED


class PieceEncoder:
    """Encodes texts with a tokenizer, given by its file's bytes. Any tokenizer encodes whole texts. One that parts texts as
    ``parts_as_told`` has the ids of a text's pieces, one after the other: a usual text is parted here (lowered letters,
    digits, marks), and a new piece goes straight to the tokenizer's model; an unusual text's runs between white space go
    through the whole tokenizer. Ids of pieces are remembered, so the library sees each piece once."""

    def __init__(self, tokenizer: bytes, end_id: int):
        from tokenizers import Tokenizer

        self.tool = tool = Tokenizer.from_str(tokenizer.decode())
        model = tool.model
        self.parted = parts_as_told(json.loads(tokenizer))
        self.kind = kind = "<u2" if max(tool.get_vocab_size(), end_id + 1) <= 1 << 16 else "<u4"
        self.end = np.array([end_id], kind).tobytes()
        self.pack = pack = lambda ids: np.array(ids, kind).tobytes()
        self.parts = _Remembered(lambda p: pack([t.id for t in model.tokenize(p.encode().decode("latin-1").translate(_BYTE_LETTERS))]))
        self.runs = _Remembered(lambda p: pack(tool.encode(p, add_special_tokens=False).ids))

    def encode(self, text: str) -> bytes:
        if not self.parted:
            return self.pack(self.tool.encode(text, add_special_tokens=False).ids) + self.end
        if not _UNUSUAL.search(text):
            return b"".join(map(self.parts.__getitem__, _PART.findall(text.lower()))) + self.end
        runs = [text] if _SEPARATORS.search(text) else text.split()
        return b"".join(map(self.runs.__getitem__, runs)) + self.end


MANIFEST = "file string, part int, number int, first_key binary, rows long, tokens long, bytes long"


def write_tables(docs: DataFrame, path: str, tokenizer: str, end_id: int = END_ID, text_col: str = "text", id_col: str = "doc_id", file_bytes: int = FILE_BYTES) -> DataFrame:
    """Encodes every document and writes shard files; returns the manifest, one row a file.

    Rows are dealt by ranges of the identifier, so files hold disjoint ranges in order of (part, number). A null text is
    empty; a null identifier sorts first; repeated identifiers stay, ordered by their texts. The tokenizer's file is read
    on the driver and its bytes go to the tasks.
    """
    rules = Path(tokenizer).read_bytes()
    shipped = docs.sparkSession.sparkContext.broadcast(rules)
    digest = hashlib.sha256(rules).hexdigest()
    slim = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    spark = docs.sparkSession
    ranged = slim.repartitionByRange(spread(spark), F.col("doc_id").asc_nulls_first(), F.crc32("text")).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), F.crc32("text"), "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import os

        from pyspark import TaskContext

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        encoder = worker_state(f"pieces {digest} {end_id}", lambda: PieceEncoder(shipped.value, end_id))
        part, number, table = TaskContext.get().partitionId(), 0, None

        def close(table, number):
            name = f"{path}/part-{part:06d}-{number:04d}.sst"
            first, rows, tokens = table.keys[0], table.rows, table.tokens
            size = put_whole(name, table.close())
            values = [[name], [part], [number], [first], [rows], [tokens], [size]]
            kinds = [pa.string(), pa.int32(), pa.int32(), pa.binary(), pa.int64(), pa.int64(), pa.int64()]
            return pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(values, kinds, strict=True)], names=[x.split()[0] for x in MANIFEST.split(", ")])

        for batch in batches:
            for ident, text in zip(batch.column(0), batch.column(1), strict=True):
                table = table or TableWriter(len(encoder.end))
                table.add(key_of(ident.as_py()), encoder.encode(text.as_py()))
                if table.held >= file_bytes:
                    yield close(table, number)
                    table, number = None, number + 1
        if table:
            yield close(table, number)

    return ranged.mapInArrow(run, MANIFEST)


READ_TYPE = "part int, number int, row long, doc_id long, local_start long, n_tokens long, ids_crc32 long"


def read_tables(spark: SparkSession, files: str) -> DataFrame:
    """Every document of the shard files, with its place in the file and a checksum of its ids as 32-bit numbers."""
    found = spark.read.format("binaryFile").load(files).select("path", "content")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [x.split()[0] for x in READ_TYPE.split(", ")]
        kinds = [pa.int32(), pa.int32(), *[pa.int64()] * 5]
        for batch in batches:
            for path, content in zip(batch.column(0), batch.column(1), strict=True):
                part, number = map(int, path.as_py().rsplit("/", 1)[1].removesuffix(".sst").split("-")[1:])
                rows, at = [], 0
                for i, (ident, ids) in enumerate(TableReader.of(content.as_buffer().to_pybytes()).scan()):
                    rows.append((part, number, i, ident, at, len(ids), zlib.crc32(ids.astype("<u4").tobytes())))
                    at += len(ids)
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)

    return found.mapInArrow(run, READ_TYPE)


def lookup(system, path: str, ident: int | None) -> np.ndarray | None:
    """One document's ids from a file of a pyarrow file system, by ranged reads."""
    with system.open_input_file(path) as f:
        return TableReader(lambda at, size: f.read_at(size, at), f.size()).get(ident)


def table_round_trip(docs: DataFrame, tokenizer: str, end_id: int = END_ID, text_col: str = "text", id_col: str = "doc_id", file_bytes: int = FILE_BYTES) -> DataFrame:
    """Writes the shard files into the shared folder and reads them back: doc_id, start, n_tokens, ids_crc32.

    A null or empty text has its end id alone; a null identifier sorts first; repeated rows are documents of their own;
    texts are encoded whole, whatever their length; other columns are left out; an empty table gives an empty result.
    """
    spark = docs.sparkSession
    path = scratch_path(spark, "sst")
    manifest = materialise(write_tables(docs, path, tokenizer, end_id, text_col, id_col, file_bytes), "sst-manifest")
    if manifest.isEmpty():
        return spark.createDataFrame([], "doc_id long, start long, n_tokens long, ids_crc32 long")
    # parts first, each with few rows, then files inside a part: no task ever sees all files
    per_part = manifest.groupBy("part").agg(F.sum("tokens").alias("t"))
    ahead = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    parts = per_part.select("part", F.coalesce(F.sum("t").over(ahead), F.lit(0)).alias("p0"))
    inside = Window.partitionBy("part").orderBy("number").rowsBetween(Window.unboundedPreceding, -1)
    starts = manifest.select("part", "number", F.coalesce(F.sum("tokens").over(inside), F.lit(0)).alias("f0")).join(parts, "part")
    back = read_tables(spark, f"{path}/*.sst").join(starts, ["part", "number"])
    return back.select("doc_id", (F.col("p0") + F.col("f0") + F.col("local_start")).alias("start"), "n_tokens", "ids_crc32")
