"""Packing by power-of-two decomposition: pieces of binary lengths, one piece a sequence, sequences bucketed by length.

A document of L tokens gives floor(L / longest) pieces of the longest length and then one piece for each set bit of the
rest, long pieces first. Every sequence is one piece, so none crosses documents and none is padded; a batch draws
sequences of one length from one bucket.

Tokens are those of a public word-level byte-pair tokenizer. Its pre-tokenizer never joins characters across white
space, so the ids of a text are the ids of its chunks between white space, one after the other. Chunks recur, so a worker
keeps the ids of chunks it has met and only runs the tokenizer over new ones.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from goodcrawl.llm.common import documents, ship

LONGEST = 4096
END_ID = 2
TOKENIZER = "word_bpe_49k.json"
#: Chunks whose ids a worker keeps, and ids and characters of them; the store starts anew beyond either.
KEPT_CHUNKS, KEPT_SIZE = 1_000_000, 32_000_000
#: Characters of text that are tokenized together.
TOGETHER = 4_000_000
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, bucket int"


def tokenizer_path(name: str = TOKENIZER) -> str:
    from goodcrawl import _tokenizer_assets

    return _tokenizer_assets.path(name)


class ChunkTokenizer:
    """Ids of texts, equal to the tokenizer's own, through a store of chunk ids in flat arrays."""

    def __init__(self, path: str, keep: int = KEPT_CHUNKS):
        from tokenizers import Tokenizer

        self.tokenizer, self.keep = Tokenizer.from_file(path), keep
        self._reset()

    def _reset(self) -> None:
        self.at: dict[str, int] = {}
        self.characters = 0
        self.starts, self.lengths, self.flat, self.used = np.zeros(1024, np.int64), np.zeros(1024, np.int64), np.zeros(1 << 16, np.uint32), 0

    def _learn(self, chunks: list[str]) -> None:
        base = len(self.at)
        found = self.tokenizer.encode(chunks, is_pretokenized=True, add_special_tokens=False)
        ids = np.array(found.ids, np.uint32)
        sizes = np.bincount(np.array([-1 if w is None else w for w in found.word_ids], np.int64), minlength=len(chunks)) if len(ids) else np.zeros(len(chunks), np.int64)
        while base + len(chunks) > len(self.starts):
            self.starts, self.lengths = np.concatenate([self.starts, self.starts]), np.concatenate([self.lengths, self.lengths])
        while self.used + len(ids) > len(self.flat):
            self.flat = np.concatenate([self.flat, self.flat])
        self.lengths[base : base + len(chunks)] = sizes
        self.starts[base : base + len(chunks)] = self.used + np.cumsum(sizes) - sizes
        self.flat[self.used : self.used + len(ids)] = ids
        self.used += len(ids)
        self.characters += sum(map(len, chunks))
        self.at.update(zip(chunks, range(base, base + len(chunks)), strict=True))

    def ids(self, texts: pa.Array) -> list[np.ndarray]:
        """Ids of each text; chunks are numbered in Arrow, and only those of a batch that differ are looked up."""
        lists = pc.ascii_split_whitespace(texts.cast(pa.large_string()))
        coded = lists.flatten().dictionary_encode()
        chunks = coded.dictionary.to_pylist()
        new = [c for c in chunks if c not in self.at]
        if new and (len(self.at) + len(new) > self.keep or self.used + self.characters > KEPT_SIZE):
            self._reset()
            new = chunks
        if new:
            self._learn(new)
        known = np.fromiter(map(self.at.__getitem__, chunks), np.int64, len(chunks))
        slot = known[coded.indices.to_numpy()]
        n = self.lengths[slot]
        ends = np.cumsum(n)
        flat = self.flat[np.repeat(self.starts[slot] - (ends - n), n) + np.arange(int(n.sum()))]
        bounds = np.concatenate([[0], ends])[lists.offsets.to_numpy() - lists.offsets[0].as_py()]
        return np.split(flat, bounds[1:-1]) if len(texts) else []


_coders: dict[str, ChunkTokenizer] = {}


def coder_of(path: str) -> ChunkTokenizer:
    """The tokenizer of this Python worker; it keeps its chunks from task to task."""
    if path not in _coders:
        _coders[path] = ChunkTokenizer(path)
    return _coders[path]


def binary_pieces(tokens: int, longest: int = LONGEST) -> Iterator[tuple[int, int]]:
    """(start, length) of the pieces of a document."""
    start = 0
    while tokens - start >= longest:
        yield start, longest
        start += longest
    while start < tokens:
        length = 1 << ((tokens - start).bit_length() - 1)
        yield start, length
        start += length


def piece_rows(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", path: str | None = None, longest: int = LONGEST, end_id: int = END_ID, with_ids: bool = False) -> DataFrame:
    """A row for each piece: doc_id, start, length, ids_crc32, doc_tokens, bucket (log2 of the length), ids if asked for.

    A null or empty text is a document of its end id alone: one piece of length 1. Rows of one doc_id are documents of
    their own. An empty table has no pieces. ``longest`` is a power of two. Each text is read whole, and one text at a
    time is held beyond a batch of ``TOGETHER`` characters.
    """
    ship(docs.sparkSession)
    path = path or tokenizer_path()

    def pieces(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = coder_of(path)

        def flush(ids: list, texts: list[str]) -> pa.RecordBatch:
            rows: list[tuple] = []
            for doc, own in zip(ids, coder.ids(pa.array(texts, pa.large_string())), strict=True):
                own = np.append(own, np.uint32(end_id)).astype("<u4")
                raw = own.tobytes()
                for start, length in binary_pieces(len(own), longest):
                    row = (doc, start, length, zlib.crc32(raw[4 * start : 4 * (start + length)]), len(own), length.bit_length() - 1)
                    rows.append((*row, own[start : start + length].tolist()) if with_ids else row)
            columns = list(zip(*rows, strict=True))
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, [*[pa.int64()] * 5, pa.int32(), pa.list_(pa.int32())], strict=False)], ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "bucket", *["ids"] * with_ids])

        for batch in batches:
            ids, texts, size = [], [], 0
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                text = text.as_py() or ""
                ids.append(doc)
                texts.append(text)
                size += len(text)
                if size >= TOGETHER:
                    yield flush(ids, texts)
                    ids, texts, size = [], [], 0
            if ids:
                yield flush(ids, texts)

    return docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].alias("text")).mapInArrow(pieces, PIECES + (", ids array<int>" if with_ids else ""))


def packed(docs: DataFrame, **options) -> DataFrame:
    """Pieces with sequence_id and offset: each piece fills a sequence of its own length, so the offset is 0.

    A sequence's number holds the partition it was cut in and its place there; it is unique in the result.
    """
    return piece_rows(docs, **options).withColumns({"sequence_id": F.monotonically_increasing_id(), "offset": F.lit(0).cast("long")})


def bucket_report(pieces: DataFrame, longest: int = LONGEST) -> DataFrame:
    """Sequences and tokens of each bucket, and the padding that one piece a padded sequence would have cost."""
    return pieces.groupBy("bucket").agg(F.count("*").alias("sequences"), F.sum("length").alias("tokens"), F.sum(F.lit(longest) - F.col("length")).alias("padding_saved"))


def batches(pieces: DataFrame, tokens: int = 1 << 20) -> DataFrame:
    """pieces with ``batch``: (bucket, number) of the batch a sequence trains in, of about ``tokens`` tokens of one length.

    Sequences are dealt to their bucket's batches by a hash, so no task holds a bucket; the counts of a dozen buckets size them.
    """
    sizes = pieces.groupBy("bucket").agg(F.greatest(F.lit(1), F.ceil(F.sum("length") / tokens)).alias("_n"))
    rows = pieces.join(F.broadcast(sizes), "bucket")
    return rows.withColumn("batch", F.struct("bucket", F.pmod(F.xxhash64("doc_id", "start", "sequence_id"), F.col("_n")).alias("number"))).drop("_n")


def op4_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset, bucket of each piece; see ``piece_rows``."""
    return packed(documents(spark, sf_dir)).select("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "bucket")
