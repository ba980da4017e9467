"""Token ids as length-delimited binary records.

A record file is a sequence of frames, in ascending id order over all files by part number:
  unsigned 64-bit payload length | masked CRC-32 of those 8 bytes | payload | masked CRC-32 of the payload | byte 0A
all little-endian; masked(c) = rotate right 15, plus A282EAD8 (hex), modulo 2**32. The payload has
  signed 64-bit document id | 1 if there is an id, else 0 | bytes of a token id (2 or 4) | unsigned 32-bit count | ids.
Spark's own text writer writes the frames (it copies bytes as they are and adds the 0A), so that any Hadoop file
system, task retries and the commit protocol work. The offset index is a table: file, part, offset and length of
each frame, for reads in shuffled order.
"""

from __future__ import annotations

import json
import os
import re
import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window

from tallykeep.llm import common

common.ship(__name__)

MASK_ADD = 0xA282EAD8
CACHED_PIECES = 1_500_000
#: Bytes of texts that are encoded at once: more, and each new piece is looked up less often.
TEXT_BYTES = 1 << 19
STARTS = np.zeros(256, bool)
STARTS[[32, 10, 46, 44]] = True
#: Places where a split could fall into a pre-token: other white space, stops and commas behind marks or white space, white space at an end or in a row.
RISKY = (re.compile(r"[^\S \n]"), re.compile(r"[.,](?<=[\W_].)"))
IN_A_ROW = ("  ", " \n", "\n ", "\n\n")


def risky(text: str) -> bool:
    return text[0] in " \n.," or text[-1] in " \n" or any(x in text for x in IN_A_ROW) or any(r.search(text) for r in RISKY)


def masked_crc(data: bytes) -> int:
    c = zlib.crc32(data)
    return (((c >> 15) | (c << 17)) + MASK_ADD) & 0xFFFFFFFF


def frame(doc_id: int | None, ids: bytes, width: int) -> bytes:
    payload = struct.pack("<qBBI", doc_id or 0, doc_id is not None, width, len(ids) // width) + ids
    head = struct.pack("<Q", len(payload))
    return b"".join((head, struct.pack("<I", masked_crc(head)), payload, struct.pack("<I", masked_crc(payload))))


def frames(data: bytes):
    """(offset, length without 0A, id, numpy ids) of each frame; ValueError where a checksum or length is wrong."""
    at = 0
    while at < len(data):
        head = data[at : at + 8]
        (size,), (crc,) = struct.unpack("<Q", head), struct.unpack_from("<I", data, at + 8)
        end = at + 12 + size
        payload = data[at + 12 : end]
        if crc != masked_crc(head) or len(data) < end + 5 or struct.unpack_from("<I", data, end)[0] != masked_crc(payload) or data[end + 4] != 10:
            raise ValueError(f"broken record at byte {at}")
        doc_id, has_id, width, count = struct.unpack_from("<qBBI", payload)
        ids = np.frombuffer(payload, "<u2" if width == 2 else "<u4", count, 14)
        yield at, end + 4 - at, doc_id if has_id else None, ids
        at = end + 5


class Places:
    """Numbers 64-bit hashes in the order in which they are added: an open hash table in two arrays."""

    def __init__(self):
        self.keys, self.values, self.n = np.zeros(1 << 12, np.uint64), np.zeros(1 << 12, np.int32), 0

    def __len__(self) -> int:
        return self.n

    def slots(self, hashes: np.ndarray) -> np.ndarray:
        """The slot of each hash, or the empty one where it would go."""
        mask = np.uint64(len(self.keys) - 1)
        at = (hashes >> np.uint64(1)) & mask
        todo = np.arange(len(hashes))
        while len(todo):
            held = self.keys[at[todo]]
            todo = todo[(held != hashes[todo]) & (held != 0)]
            at[todo] = (at[todo] + np.uint64(1)) & mask
        return at

    def find(self, hashes: np.ndarray) -> np.ndarray:
        """Their numbers, -1 for unknown ones."""
        at = self.slots(hashes)
        return np.where(self.keys[at] == hashes, self.values[at], -1).astype(np.int64)

    def add(self, hashes: np.ndarray) -> None:
        """Different hashes, none of them known."""
        if 2 * (self.n + len(hashes)) > len(self.keys):
            used = self.keys != 0
            keys, values = self.keys[used], self.values[used]
            size = 1 << int(2 * (self.n + len(hashes))).bit_length()
            self.keys, self.values = np.zeros(size, np.uint64), np.zeros(size, np.int32)
            self.put(keys, values)
        self.put(hashes, np.arange(self.n, self.n + len(hashes), dtype=np.int32))
        self.n += len(hashes)

    def put(self, hashes: np.ndarray, values: np.ndarray) -> None:
        while len(hashes):
            at = self.slots(hashes)
            _, first = np.unique(at, return_index=True)  # of those that want one slot the first gets it
            self.keys[at[first]], self.values[at[first]] = hashes[first], values[first]
            rest = np.ones(len(hashes), bool)
            rest[first] = False
            hashes, values = hashes[rest], values[rest]


class PieceEncoder:
    """Encodes texts with a byte-level BPE tokenizer piece by piece, with a cache of pieces.

    A pre-token always starts at a space or line feed between two characters that are no white space, and at a full
    stop or comma behind a letter or digit; texts are split there. Texts with other places that look alike, and those
    that hold an added token such as <|endoftext|>, go to the tokenizer whole. numpy finds the pieces of many texts at once; a piece is known by a 64-bit hash of its bytes and
    of whether a space stands before it. New pieces are encoded by the tokenizer.
    """

    def __init__(self, config: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_str(config)
        self.width = 2 if self.tokenizer.get_vocab_size(with_added_tokens=True) <= 1 << 16 else 4
        self.kind = "<u2" if self.width == 2 else "<u4"
        self.line = self.tokenizer.encode("\n", add_special_tokens=False).ids
        self.clear()
        parts = json.loads(config)
        plain = parts.get("normalizer") is None and (parts.get("pre_tokenizer") or {}).get("type") == "ByteLevel" and parts["pre_tokenizer"].get("use_regex", True)
        self.letters = byte_letters() if plain else None
        # behind a normalizer any text may hold one
        self.added = tuple(t["content"] for t in parts.get("added_tokens") or []) if parts.get("normalizer") is None else ("",)

    def risky(self, text: str) -> bool:
        return risky(text) or any(x in text for x in self.added)

    def batch(self, texts: list[str]) -> list[bytes]:
        return [np.array(e.ids, self.kind).tobytes() for e in self.tokenizer.encode_batch(texts, add_special_tokens=False)]

    def clear(self) -> None:
        self.known = Places()  # place of a piece by its hash
        self.first, self.size = np.zeros(1024, np.int32), np.zeros(1024, np.int32)
        self.pool, self.used = np.zeros(1 << 16, self.kind), 0

    def learn(self, hashes: np.ndarray, pieces: list[str]) -> None:
        """Knows the pieces, given with the space before them if there is one."""
        ids: list[list[int] | None] = [None] * len(pieces)
        rest = []
        for i, p in enumerate(pieces):
            if self.letters is not None and (p[1:] if p[0] == " " else p).isalpha():  # one pre-token
                ids[i] = [x.id for x in self.tokenizer.model.tokenize(p.encode().decode("latin-1").translate(self.letters))]
            else:
                rest.append(i)
        for k in range(0, len(rest), 4_000):
            part = rest[k : k + 4_000]
            for i, x in zip(part, self.lines([pieces[i] for i in part])):
                ids[i] = x
        n, sizes = len(self.known), np.fromiter(map(len, ids), np.int64, len(ids))
        new = np.fromiter((x for one in ids for x in one), self.kind, int(sizes.sum()))
        while len(self.first) < n + len(ids):
            self.first, self.size = np.concatenate([self.first, self.first]), np.concatenate([self.size, self.size])
        while len(self.pool) < self.used + len(new):
            self.pool = np.concatenate([self.pool, self.pool])
        self.size[n : n + len(ids)] = sizes
        self.first[n : n + len(ids)] = self.used + np.cumsum(sizes) - sizes
        self.pool[self.used : self.used + len(new)] = new
        self.used += len(new)
        self.known.add(hashes)

    def lines(self, pieces: list[str]) -> list[list[int]]:
        """Ids of pieces that have no line feed but a first one, encoded as lines of one text."""
        together = "".join(p if p[0] == "\n" else "\n" + p for p in pieces) + "\n"
        ids = self.tokenizer.encode(together, add_special_tokens=False).ids
        ends = [i for i, x in enumerate(ids) if x == self.line[0]]
        if len(self.line) != 1 or len(ends) != len(pieces) + 1 or any(x in together for x in self.added):  # some other vocabulary
            return [e.ids for e in self.tokenizer.encode_batch(pieces, add_special_tokens=False)]
        return [ids[i + (p[0] != "\n") : j] for p, i, j in zip(pieces, ends, ends[1:])]

    def encode(self, texts: list[str | None]) -> list[bytes]:
        out: list[bytes] = [b""] * len(texts)
        whole = [i for i, t in enumerate(texts) if t and self.risky(t)]
        for i, ids in zip(whole, self.batch([texts[i] for i in whole])):
            out[i] = ids
        skip = set(whole)
        plain = [i for i, t in enumerate(texts) if t and i not in skip]
        if plain:
            for i, ids in zip(plain, self.encode_plain([texts[i].encode() for i in plain])):
                out[i] = ids
        return out

    def encode_plain(self, texts: list[bytes]) -> list[bytes]:
        data = b" ".join(texts) + b" "
        a = np.frombuffer(data, np.uint8)
        starts = np.concatenate([[0], np.flatnonzero(STARTS[a])])  # the last is the end
        sizes = np.fromiter(map(len, texts), np.int64, len(texts))
        begins = np.concatenate([[0], np.cumsum(sizes + 1)])
        heads = np.searchsorted(starts, begins - 1)  # the space before a text is its first piece's
        heads[0] = 0
        spaced = a[starts] == 32
        spaced[0] = False
        low, high = starts[:-1] + spaced[:-1], starts[1:]
        spaced = spaced[:-1]
        spaced[heads[:-1]] = False
        up, down = common.powers(common.BYTE_MULT, len(a))
        sums = np.zeros(len(a) + 1, np.uint64)
        np.cumsum(common.byte_codes(False)[a] * up[: len(a)], out=sums[1:])
        hashes = common.mixed((sums[high] - sums[low]) * down[low] + (2 * (high - low) + spaced).astype(np.uint64)) | np.uint64(1)  # 0 is for empty slots
        kinds, at, inverse = np.unique(hashes, return_index=True, return_inverse=True)
        if len(self.known) + len(kinds) > CACHED_PIECES:
            self.clear()
        places = self.known.find(kinds)
        new = np.flatnonzero(places < 0)
        if len(new):
            places[new] = len(self.known) + np.arange(len(new))
            own = at[new]
            self.learn(kinds[new], [(" " if s else "") + data[i:j].decode() for i, j, s in zip(low[own].tolist(), high[own].tolist(), spaced[own].tolist())])
        place = places[inverse]
        size = self.size[place]
        ends = np.cumsum(size, dtype=np.int64)
        ids = self.pool[np.repeat(self.first[place] - ends + size, size) + np.arange(ends[-1])].tobytes()
        cuts = (np.concatenate([[0], ends])[heads] * self.width).tolist()
        return [ids[i:j] for i, j in zip(cuts, cuts[1:])]


def byte_letters() -> dict[int, str]:
    """The letter that byte-level BPE writes for each byte: printable bytes stand for themselves, the others follow from 256 on."""
    own = {*range(33, 127), *range(161, 173), *range(174, 256)}
    others = (b for b in range(256) if b not in own)
    return {b: chr(b) for b in own} | {b: chr(256 + k) for k, b in enumerate(others)}


def encoder(config: str) -> PieceEncoder:
    return common.process_cache(f"pieces-{zlib.crc32(config.encode())}-{len(config)}", lambda: PieceEncoder(config))


def framing(config: str, end_id: int):
    def run(batches):
        common.task_of("token-records")
        own = encoder(config)
        end = np.array([end_id], own.kind).tobytes()
        for batch in batches:
            for a, data in common.pieces(batch.column(1), TEXT_BYTES):
                texts = [None if t is None else t.decode("utf-8", "replace") for t in data]
                ids = batch.column(0).slice(a, len(data)).to_pylist()
                yield pa.RecordBatch.from_arrays([pa.array([frame(i, x + end, own.width) for i, x in zip(ids, own.encode(texts))], pa.binary())], ["value"])

    return run


def parsing(keep_ids: bool):
    def run(batches):
        for batch in batches:
            for path, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                part, rows, start = int(re.search(r"part-(\d+)", path)[1]), [], 0
                for offset, length, doc_id, ids in frames(data):
                    rows.append((path, part, offset, length, doc_id, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes()), *([ids.astype("i4")] * keep_ids)))
                    start += len(ids)
                for k in range(0, len(rows), 5000):
                    yield pa.RecordBatch.from_arrays([pa.array(list(x), t) for x, t in zip(zip(*rows[k : k + 5000]), INDEX_TYPES)], [*INDEX_NAMES, *["ids"] * keep_ids])

    return run


INDEX_NAMES = ["file", "part", "at", "length", "doc_id", "start_in_file", "n_tokens", "ids_crc32"]
INDEX_TYPES = [pa.string(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int32())]
INDEX_SCHEMA = "file string, part int, at bigint, length bigint, doc_id bigint, start_in_file bigint, n_tokens bigint, ids_crc32 bigint"


def write_records(docs: DataFrame, path: str, tokenizer_file: str, end_id: int = 2, partitions: int | None = None, id_col: str = "doc_id", text_col: str = "text") -> None:
    """Encode every text and write record files to path, in ascending id order (null ids first; equal ids in any order).

    Null and empty texts give the end id alone. partitions: files; by default spark.sql.shuffle.partitions, and more
    where the input has over 64 MB for each, as a file is read back as one row. Other columns are not read.
    """
    with open(tokenizer_file, encoding="utf-8") as f:
        config = f.read()
    spark = docs.sparkSession
    rows = docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].alias("text"))
    size = int(str(docs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    n = partitions or max(int(spark.conf.get("spark.sql.shuffle.partitions")), min(200_000, size >> 26))
    ordered = rows.repartitionByRange(n, F.col("doc_id").asc()).sortWithinPartitions("doc_id")
    out = ordered.mapInArrow(common.tidy(framing(config, end_id)), "value binary")
    with common.small_batches(spark):
        out.select(F.col("value").cast("string").alias("value")).write.option("lineSep", "\n").text(path)


def scan_records(spark: SparkSession, path: str, with_ids: bool = False) -> DataFrame:
    """Every frame of the files at path, checksums verified: the index columns, and the ids if asked for."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path).select("path", "content")
    return files.mapInArrow(common.tidy(parsing(with_ids)), INDEX_SCHEMA + ", ids array<int>" * with_ids)


def write_index(spark: SparkSession, path: str, index_path: str) -> DataFrame:
    """The offset index of the files at path, written as a table; returns it with start, the ids of all documents before."""
    scan_records(spark, path).write.parquet(index_path)
    index = spark.read.schema(INDEX_SCHEMA).parquet(index_path)
    # one row for each file, so this window has as many rows as there are files
    files = index.groupBy("part").agg(F.sum("n_tokens").alias("in_file"))
    before = files.select("part", (F.sum("in_file").over(Window.orderBy("part")) - F.col("in_file")).alias("before"))
    return index.join(F.broadcast(before), "part").withColumn("start", F.col("before") + F.col("start_in_file"))


def token_records(docs: DataFrame, tokenizer_file: str, end_id: int = 2, **more) -> DataFrame:
    """Write, index and read back; one row for each document: doc_id, start, n_tokens, ids_crc32, file, at, length."""
    spark = docs.sparkSession
    path = common.shared_dir(spark, "token-records")
    write_records(docs, f"{path}/records", tokenizer_file, end_id, **more)
    return write_index(spark, f"{path}/records", f"{path}/index").select("doc_id", "start", "n_tokens", "ids_crc32", "file", "at", "length")
