"""Byte-level BPE encoding and decoding through one global shuffle of distinct words.

Map tasks cut texts into blocks of bounded size and explode each text into words (runs of pre-tokens that no merge
crosses) with their positions.  A block keeps, for each distinct word, one entry, and the positions as indexes into
its entries.  The entries travel, packed by word hash, to the one task that owns a word; it encodes every distinct
word once.  Ids join back to the blocks, where each text is reassembled by position.  No stage holds more than a block
or one hash range of the words of a block, and a frequent word costs one entry a block.

Decoding looks ids up in the token-byte table, whose size is the vocabulary's.
"""

from __future__ import annotations

import base64
import hashlib
import re
import struct

import numpy as np
import pandas as pd
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.scratch import materialise

#: Characters in a block (one longer text is a block of its own), and ranges of word hashes: at least so many, else one
#: for each partition of the input, so that a range's words do not grow with it, up to where a block's share gets small.
BLOCK_CHARS, RANGES, MOST_RANGES = 32_000_000, 64, 4096
#: Distinct words that a task keeps encoded.
CACHE_WORDS = 400_000
#: White space as Unicode defines it, which the tokenizer's pattern means by ``\\s``.
_WS = "\\t-\\r \\x85\\xa0\\u1680\\u2000-\\u200a\\u2028\\u2029\\u202f\\u205f\\u3000"
#: A word: a run of other characters with the space before it, or white space as the pattern cuts it.
_WORDS = re.compile(f" ?[^{_WS}]+|[{_WS}]+(?![^{_WS}])|[{_WS}]+")


#: Marks that end a word; after a letter or digit the pattern begins a match of its own there.
_MARKS = ".,;:!?#$%&*"


def split_marks(word: str) -> tuple[str, str]:
    """A word without the marks that end it, and those marks, where that splits no match of the pattern."""
    stem = word.rstrip(_MARKS)
    return (stem, word[len(stem) :]) if stem != word and stem[-1:].isalnum() else (word, "")


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


class WordBpe:
    """Encodes words: each match of the pattern separately, by the ranks."""

    def __init__(self, path: str, pattern: str):
        import tiktoken

        self.encoding = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=read_ranks(path), special_tokens={})
        self.ids: dict[bytes, bytes] = {}

    def encode(self, words: list[bytes]) -> list[bytes]:
        known = self.ids
        if new := [w for w in set(words) if w not in known]:
            for w, ids in zip(new, map(self.encoding.encode_ordinary, [w.decode() for w in new])):
                known[w] = np.array(ids, "<u4").tobytes()
        out = [known[w] for w in words]
        if len(known) > CACHE_WORDS:
            for w in list(known)[CACHE_WORDS // 2 :]:
                del known[w]
        return out


def _squeeze(a: bytes) -> bytes:
    return zstandard.ZstdCompressor(level=3).compress(a)


def _expand(a: bytes) -> bytes:
    return zstandard.ZstdDecompressor().decompress(a)


def _pack(values: np.ndarray) -> bytes:
    """Non-negative integers, compressed by byte planes; small values leave the upper planes empty."""
    width = max(1, (int(values.max()).bit_length() + 7) // 8) if values.size else 1
    planes = values.astype("<u4").view(np.uint8).reshape(-1, 4)[:, :width].T
    return bytes([width]) + _squeeze(np.ascontiguousarray(planes).tobytes())


def _unpack(data: bytes) -> np.ndarray:
    planes = np.frombuffer(_expand(data[1:]), np.uint8).reshape(data[0], -1)
    out = np.zeros((planes.shape[1], 4), np.uint8)
    out[:, : data[0]] = planes.T
    return out.view("<u4").ravel()


_BLOCK = "block long, part int, ids binary, sizes binary, body binary"


def _explode(id_type: pa.DataType, block_chars: int, ranges: int):
    """Blocks: part -1 has the texts' sizes and entry indexes, part r the distinct words of hash range r.

    Entries are numbered by falling frequency; the hash range of each, in that order, restores it from the ranges' own.
    """
    from pyspark import TaskContext

    def run(batches):
        where, serial = TaskContext.get().partitionId(), 0
        places: dict[str, int] = {}
        ids: list[pa.Array] = []
        sizes: list[int] = []
        at: list[np.ndarray] = []
        chars = 0

        def send():
            nonlocal serial
            block = (where << 32) | serial
            serial += 1
            entries: dict[str, int] = {}
            pair = np.full((len(places), 2), -1, np.int64)
            for k, w in enumerate(places):
                stem, marks = split_marks(w)
                pair[k, 0] = entries.setdefault(stem, len(entries))
                if marks:
                    pair[k, 1] = entries.setdefault(marks, len(entries))
            chunks = np.concatenate(at)
            both = pair[chunks]
            per_text = np.diff(np.concatenate([[0], np.cumsum(1 + (both[:, 1] >= 0))])[np.concatenate([[0], np.cumsum(sizes)])])
            stream = both.ravel()
            stream = stream[stream >= 0]
            by_use = np.argsort(-np.bincount(stream, minlength=len(entries)), kind="stable")
            rank = np.empty(len(entries), np.int64)
            rank[by_use] = np.arange(len(entries))
            listed = [w.encode() for w in entries]
            words = [listed[i] for i in by_use]
            part = np.fromiter((hash_of(w) % ranges for w in words), np.int64, len(words))
            order = np.argsort(part, kind="stable")
            body = b"".join(struct.pack("<I", len(x)) + x for x in (_pack(rank[stream]), _pack(part)))
            rows = [(block, -1, _ids_bytes(pa.concat_arrays(ids), id_type), _pack(per_text), body)]
            for r, group in zip(*_runs(part[order], order)):
                mine = [words[i] for i in group]
                rows.append((block, int(r), b"", _pack(np.array([len(w) for w in mine])), _squeeze(b"".join(mine))))
            places.clear(), ids.clear(), sizes.clear(), at.clear()
            cols = list(zip(*rows))
            return pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.int32()), *(pa.array(c, pa.binary()) for c in cols[2:])], names=["block", "part", "ids", "sizes", "body"])

        for b in batches:
            for k in range(b.num_rows):
                text = b.column(1)[k].as_py() or ""
                if sizes and chars + len(text) > block_chars:
                    yield send()
                    chars = 0
                words = _WORDS.findall(text)
                put = places.setdefault
                at.append(np.fromiter([put(w, len(places)) for w in words], np.int32, len(words)))
                ids.append(b.column(0).slice(k, 1))
                sizes.append(len(words))
                chars += len(text)
        if sizes:
            yield send()

    return run


def hash_of(word: bytes) -> int:
    import xxhash

    return xxhash.xxh64_intdigest(word)


def _runs(keys: np.ndarray, order: np.ndarray):
    cuts = np.flatnonzero(np.diff(keys)) + 1
    groups = np.split(order, cuts)
    return (keys[[0, *cuts]] if keys.size else []), (groups if keys.size else [])


def _ids_bytes(array: pa.Array, kind: pa.DataType) -> bytes:
    sink = pa.BufferOutputStream()
    batch = pa.RecordBatch.from_arrays([array.cast(kind)], names=["id"])
    with pa.ipc.new_stream(sink, batch.schema) as w:
        w.write_batch(batch)
    return sink.getvalue().to_pybytes()


def _encode_parts(path: str, pattern: str):
    def run(batches):
        bpe = WordBpe(path, pattern)
        for b in batches:
            for k in range(b.num_rows):
                sizes = _unpack(b.column("sizes")[k].as_py()).astype(np.int64)
                data, cut = _expand(b.column("body")[k].as_py()), np.concatenate([[0], np.cumsum(sizes)]).tolist()
                ids = bpe.encode([data[i:j] for i, j in zip(cut, cut[1:])])
                counts = np.array([len(x) // 4 for x in ids])
                yield pa.RecordBatch.from_arrays([b.column("block").slice(k, 1), b.column("part").slice(k, 1), pa.array([b""], pa.binary()), pa.array([_pack(counts)], pa.binary()), pa.array([_pack(np.frombuffer(b"".join(ids), "<u4"))], pa.binary())], names=["block", "part", "ids", "sizes", "body"])

    return run


def _reassemble(with_ids: bool, out_type: pa.DataType, token_path: str):
    """Rows sorted by block and part: the texts of a block, then its words' ids, range by range."""
    names = ["id", "n_tokens", "ids_sha256", "decoded_sha256"] + ["ids"] * with_ids

    def run(batches):
        table = [t for t, _ in sorted(read_ranks(token_path).items(), key=lambda x: x[1])]
        head, parts = None, []

        def finish():
            ids = pa.ipc.open_stream(head[0]).read_all().column(0)
            sizes = _unpack(head[1]).astype(np.int64)
            (n,) = struct.unpack_from("<I", head[2])
            index, part = _unpack(head[2][4 : 4 + n]), _unpack(head[2][8 + n :])
            order = np.argsort(part, kind="stable")
            told = np.concatenate([_unpack(c) for c, _ in parts]).astype(np.int64) if parts else np.empty(0, np.int64)
            flat = np.concatenate([_unpack(d) for _, d in parts]) if parts else np.empty(0, "<u4")
            counts, first = np.empty(part.size, np.int64), np.empty(part.size, np.int64)
            counts[order] = told
            first[order] = np.cumsum(told) - told
            bounds = np.concatenate([[0], np.cumsum(sizes)])
            for lo in range(0, sizes.size, 512):
                rows = []
                for k in range(lo, min(lo + 512, sizes.size)):
                    at = index[bounds[k] : bounds[k + 1]]
                    c = counts[at]
                    ends = np.cumsum(c)
                    total = int(ends[-1]) if c.size else 0
                    tokens = flat[np.repeat(first[at] - (ends - c), c) + np.arange(total)].astype("<u4", copy=False)
                    decoded = b"".join(map(table.__getitem__, tokens.tolist()))
                    rows.append((total, hashlib.sha256(tokens.tobytes()).hexdigest(), hashlib.sha256(decoded).hexdigest(), tokens.astype(np.int32) if with_ids else None))
                cols = list(zip(*rows))
                arrays = [pa.concat_arrays(ids.slice(lo, 512).chunks) if ids.slice(lo, 512).num_chunks != 1 else ids.slice(lo, 512).chunk(0), pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.string()), pa.array(cols[2], pa.string())]
                if with_ids:
                    arrays.append(pa.array(cols[3], pa.list_(pa.int32())))
                yield pa.RecordBatch.from_arrays(arrays, names=names)

        for b in batches:
            for k in range(b.num_rows):
                if b.column("part")[k].as_py() == -1:
                    if head:
                        yield from finish()
                    head, parts = tuple(b.column(c)[k].as_py() for c in ("ids", "sizes", "body")), []
                else:
                    parts.append((b.column("sizes")[k].as_py(), b.column("body")[k].as_py()))
        if head:
            yield from finish()

    return run


def encode_and_decode(docs: DataFrame, rank_path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = True, block_chars: int = BLOCK_CHARS, ranges: int | None = None) -> DataFrame:
    """One row for each text: ``id_col, n_tokens, ids_sha256, decoded_sha256`` and, ``with_ids``, ``ids``.

    A null text is empty and has no ids.  Repeated rows and null ids are encoded row by row.  An empty table gives an
    empty result.
    """
    from pyspark.sql.pandas.types import to_arrow_type

    spark = docs.sparkSession
    kind = docs.schema[id_col].dataType
    arrow_kind = to_arrow_type(kind)
    if ranges is None:
        ranges = min(max(RANGES, docs.rdd.getNumPartitions()), MOST_RANGES)
    blocks = materialise(docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string")).mapInArrow(_explode(arrow_kind, block_chars, ranges), _BLOCK), "blocks")
    tasks = max(ranges, int(spark.conf.get("spark.sql.shuffle.partitions")))
    encoded = blocks.where("part >= 0").repartition(tasks, "part").mapInArrow(_encode_parts(rank_path, pattern), _BLOCK)
    both = blocks.where("part < 0").unionByName(encoded)
    whole = both.repartition(tasks, "block").sortWithinPartitions("block", "part")
    out = whole.mapInArrow(_reassemble(with_ids, arrow_kind, rank_path), f"id {kind.simpleString()}, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids)
    return out.withColumnRenamed("id", id_col)


def decode(tokens: DataFrame, rank_path: str, ids_col: str = "ids") -> DataFrame:
    """``tokens`` with the column ``decoded`` (binary): the bytes of its ids, by a join with the token-byte table.

    The table has one row for each id of the vocabulary, so it is broadcast.  Null ids give null, no ids give no bytes;
    an id outside the vocabulary gives null.
    """
    spark = tokens.sparkSession
    ranks = read_ranks(rank_path)
    table = spark.createDataFrame(pd.DataFrame({"__mp_id": list(ranks.values()), "__mp_bytes": list(ranks)}), "__mp_id int, __mp_bytes binary")
    keyed = materialise(tokens.withColumn("__mp_row", F.monotonically_increasing_id()), "tokens")
    each = keyed.select("__mp_row", F.posexplode(ids_col).alias("__mp_pos", "__mp_id")).join(F.broadcast(table), "__mp_id", "left")
    joined = each.groupBy("__mp_row").agg(F.count("*").alias("__mp_n"), F.array_sort(F.collect_list(F.when(F.col("__mp_bytes").isNotNull(), F.struct("__mp_pos", "__mp_bytes")))).alias("__mp_all"))
    joined = joined.select("__mp_row", F.when(F.size("__mp_all") == F.col("__mp_n"), F.unhex(F.array_join(F.transform("__mp_all", lambda x: F.hex(x["__mp_bytes"])), ""))).alias("decoded"))
    empty = F.when(F.size(ids_col) == 0, F.lit(b""))
    return keyed.join(joined, "__mp_row", "left").withColumn("decoded", F.coalesce("decoded", empty)).drop("__mp_row")


def op4_byte_bpe(spark, sf_dir: str) -> DataFrame:
    from meetpoint import _tokenizer_assets

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return encode_and_decode(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, with_ids=False)
