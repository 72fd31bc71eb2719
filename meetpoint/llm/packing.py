"""Packing documents into training sequences by powers of two.

A document of n tokens is cut into pieces whose lengths are powers of two of at most 4096: as many full sequences as
fit, then one piece for each set bit of the rest, longest first.  Each piece is a sequence of its own length, so no
sequence crosses documents and none needs padding; the batches of a training run draw from one length at a time.

Everything happens in the map task that reads a document: there is no shuffle.
"""

from __future__ import annotations

import os
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import worker

#: Longest sequence, the id that ends each document, and entries that a worker's word cache holds at most.
MAX_LENGTH, END_ID, CACHE_ENTRIES = 4096, 2, 300_000

#: Words of these letters only are composed and a single pre-token, so the normaliser only lower-cases them.
_LATIN = re.compile("[A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u00ff]+").fullmatch
#: Such a word with the marks that end it, which the pattern makes a pre-token of their own.
_ENDED = re.compile("([A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u00ff]+)([.,;:!?#$%&*]+)").fullmatch


def _byte_chars() -> list[str]:
    """The printable character that byte-level vocabularies write for each byte: itself, or the next one from 256 on."""
    out, spare = [], 256
    for b in range(256):
        shown = 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b <= 255
        out.append(chr(b if shown else spare))
        spare += not shown
    return out


_BYTE_CHARS = _byte_chars()


class WordEncoder:
    """Ids of the tokenizers library, one call for each distinct word.

    The tokenizer's own pattern never joins characters across white space, so the ids of a text are those of its
    white-space words in turn.  ASCII letters are lower-cased first, as the normaliser does, except in texts that hold
    a special token's opening or combining marks, where the order of the normaliser's steps could show.
    """

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.ids: dict[bytes, bytes] = {}

    def _latin(self, word: str) -> bytes:
        data = word.lower().encode()
        if data not in self.ids:
            self.ids[data] = np.array([t.id for t in self.tokenizer.model.tokenize("".join(map(_BYTE_CHARS.__getitem__, data)))], "<u4").tobytes()
        return self.ids[data]

    def _learn(self, words: list[bytes]) -> None:
        """Latin words go straight to the tokenizer's merges; the rest takes its whole way."""
        whole: list[bytes] = []
        ended: list[tuple[bytes, str, bytes]] = []
        for w in words:
            text = w.decode()
            if _LATIN(text):
                self.ids[w] = self._latin(text)
            elif m := _ENDED(text):
                ended.append((w, m[1], m[2].encode()))
            else:
                whole.append(w)
        whole += {tail for _, _, tail in ended if tail not in self.ids}
        for at in range(0, len(whole), 8192):
            part = whole[at : at + 8192]
            for w, e in zip(part, self.tokenizer.encode_batch_fast([w.decode() for w in part], add_special_tokens=False)):
                self.ids[w] = np.array(e.ids, "<u4").tobytes()
        for w, stem, tail in ended:
            self.ids[w] = self._latin(stem) + self.ids[tail]

    @staticmethod
    def words(text: bytes) -> list[bytes]:
        if not (b"<|" in text or b"\xcc" in text or b"\xcd" in text):
            text = text.lower()
        return text.split()

    def encode(self, texts: list[bytes]) -> Iterator[bytes]:
        """For each text, its ids as little-endian unsigned 32-bit integers."""
        words = [self.words(t) for t in texts]
        known = self.ids
        if new := {w for ws in words for w in ws if w not in known}:
            self._learn(list(new))
        get = known.__getitem__
        for ws in words:
            yield b"".join(map(get, ws))
        if len(known) > CACHE_ENTRIES:  # the words met first are the frequent ones
            for w in list(known)[CACHE_ENTRIES // 2 :]:
                del known[w]


_ENCODERS: dict[str, WordEncoder] = {}
worker.holds("packing", _ENCODERS.clear)


def word_encoder(path: str) -> WordEncoder:
    worker.enter("packing")
    if path not in _ENCODERS:
        _ENCODERS[path] = WordEncoder(path)
    return _ENCODERS[path]


def power_pieces(n: int, longest: int = MAX_LENGTH) -> list[tuple[int, int]]:
    """``(start, length)`` of the pieces of ``n`` tokens; all lengths are powers of two."""
    full, rest = divmod(n, longest)
    out = [(i * longest, longest) for i in range(full)]
    at = full * longest
    for bit in range(longest.bit_length() - 1, -1, -1):
        if rest >> bit & 1:
            out.append((at, 1 << bit))
            at += 1 << bit
    return out


def pack(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = True, longest: int = MAX_LENGTH) -> DataFrame:
    """One row for each piece: ``id_col, start, length, ids_crc32, doc_tokens, sequence_id, offset`` and ``ids``.

    ``ids`` (array, only ``with_ids``) are the piece's token ids; ``bucket`` is the piece's length, by which a sink
    partitions its files.  A null or empty text has the single end id.  Rows with repeated or null ids are packed row
    by row.  ``sequence_id`` is unique in the result.  An empty table gives an empty result.
    """
    if longest & (longest - 1):
        raise ValueError("longest must be a power of two")
    id_type = docs.schema[id_col].dataType.simpleString()
    fields = f"doc_id {id_type}, start long, length long, ids_crc32 long, doc_tokens long" + (", ids array<int>" if with_ids else "")

    def run(batches):
        encoder = word_encoder(tokenizer_path)
        end = np.array([END_ID], "<u4").tobytes()
        for b in batches:
            texts, ids = b.column(1), b.column(0)
            step = 256
            for lo in range(0, b.num_rows, step):
                row, start, length, crc, total, tokens = [], [], [], [], [], []
                part = [(x.as_py() or "").encode() for x in texts.slice(lo, step)]
                for k, data in enumerate(encoder.encode(part)):
                    data += end
                    n = len(data) // 4
                    view = memoryview(data)
                    for s, m in power_pieces(n, longest):
                        piece = view[4 * s : 4 * (s + m)]
                        row.append(lo + k)
                        start.append(s)
                        length.append(m)
                        crc.append(zlib.crc32(piece))
                        total.append(n)
                        if with_ids:
                            tokens.append(np.frombuffer(piece, "<i4"))
                cols = [ids.take(pa.array(row, pa.int64())), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64()), pa.array(total, pa.int64())]
                if with_ids:
                    cols.append(pa.array(tokens, pa.list_(pa.int32())))
                yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "start", "length", "ids_crc32", "doc_tokens"] + ["ids"] * with_ids)

    pieces = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string")).mapInArrow(run, fields)
    out = pieces.withColumn("sequence_id", F.monotonically_increasing_id()).withColumn("offset", F.lit(0).cast("long")).withColumn("bucket", F.col("length"))
    return out if id_col == "doc_id" else out.withColumnRenamed("doc_id", id_col)


def write_buckets(packed: DataFrame, path: str) -> None:
    """Write packed sequences partitioned by their length, the layout that a length-bucketed trainer reads."""
    packed.write.partitionBy("bucket").parquet(path)


def op10_packing(spark, sf_dir: str) -> DataFrame:
    from meetpoint import _tokenizer_assets

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return pack(docs, _tokenizer_assets.path("word_bpe_49k.json"), with_ids=False).select("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")
