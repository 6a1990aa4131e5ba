"""Packing by power-of-two decomposition.

A document's ids, closed by one end id, are cut into pieces of ``max_len`` and,
for what is left, the powers of two of its length in falling order. Pieces of
equal length share a bucket; each is a sequence by itself, so no sequence
crosses documents and none needs padding (every length is a power of two).

Sequence ids follow the buckets, longest first: pieces are range-partitioned and
sorted by length, numbered in that order, and written once with their numbers.

Defined cases: a null or empty text is the end id alone, one piece of length 1.
Texts may be of any length. Repeated rows give repeated pieces with sequences of
their own. An empty table gives no pieces. Other columns are not read.
"""

from __future__ import annotations

import os
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coupled_spark.llm.common import hold, map_arrow, materialise, settle, slices, table

_MARKS = ".,;:!?|"
# letters under this point are their own normal form, and all but one lower to one letter
_LATIN_END, _DOTTED_I = "\u0250", "\u0130"
_SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"


def binary_lengths(n: int, max_len: int) -> list[int]:
    """Piece lengths of a document of ``n`` ids."""
    rest = n % max_len
    return [max_len] * (n // max_len) + [1 << b for b in range(max_len.bit_length() - 1, -1, -1) if rest >> b & 1]


class ChunkEncoder:
    """Encodes text by white-space-free chunks, remembering a bounded number of them.

    Exact because the tokenizer drops white space before it looks for words, so
    that no token and no merge ever spans a blank, a tab or a line end. Most new
    chunks are a Latin word with common marks behind it: the tokenizer lowers such
    words and takes word and marks apart, so the words are encoded many at a time,
    blanks between them, and told apart again by the tokens that end a word.
    """

    def __init__(self, tokenizer_file: str, remember: int = 300_000):
        # a task has one core: the library's own threads would only wait for each other
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(tokenizer_file)
        self.tokenizer.encode_special_tokens = True
        vocabulary = self.tokenizer.get_vocab()
        self.ends = np.zeros(max(vocabulary.values()) + 1, dtype=bool)
        for token, rank in vocabulary.items():
            self.ends[rank] = token.endswith("</w>")
        self.remember = remember
        self.known: dict[str, bytes] = {"": b""}
        self.words: dict[str, bytes] = {}
        self.marks: dict[str, bytes] = {"": b""}

    def _encode(self, chunks: list[str]) -> dict[str, bytes]:
        out = {}
        for lo in range(0, len(chunks), 4096):
            part = chunks[lo : lo + 4096]
            for chunk, e in zip(part, self.tokenizer.encode_batch_fast(part, add_special_tokens=False), strict=True):
                out[chunk] = np.asarray(e.ids, dtype="<u4").tobytes()
        return out

    def _encode_words(self, words: list[str]) -> dict[str, bytes]:
        out = {}
        for lo in range(0, len(words), 4096):
            part = words[lo : lo + 4096]
            ids = np.asarray(self.tokenizer.encode_batch_fast([" ".join(part)], add_special_tokens=False)[0].ids, dtype="<u4")
            cuts = (np.flatnonzero(self.ends[ids]) + 1) * 4
            if len(cuts) != len(part):
                out |= self._encode(part)
                continue
            data, start = ids.tobytes(), 0
            for word, end in zip(part, cuts.tolist(), strict=True):
                out[word] = data[start:end]
                start = end
        return out

    def _new(self, chunks: list[str]) -> dict[str, bytes]:
        split, odd, words = [], [], set()
        for chunk in chunks:
            stem = chunk.rstrip(_MARKS)
            if stem.isalpha() and max(stem) < _LATIN_END and _DOTTED_I not in stem:
                word, marks = stem.lower(), chunk[len(stem) :]
                split.append((chunk, word, marks))
                if word not in self.words:
                    words.add(word)
                if marks not in self.marks:
                    self.marks |= self._encode([marks])
            else:
                odd.append(chunk)
        fresh = self._encode_words(list(words))
        own, marked = self.words, self.marks
        out = {chunk: (own[word] if word in own else fresh[word]) + marked[marks] for chunk, word, marks in split}
        if len(own) < self.remember:
            own |= fresh
        if len(marked) > 10_000:
            self.marks = {"": b""}
        return out | self._encode(odd)

    def encode_column(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts of a column in one array, and where each text's ids end.

        Chunks are split and numbered by Arrow; Python sees a slice's distinct chunks only.
        """
        split = pc.ascii_split_whitespace(pc.fill_null(column, ""))
        numbered = split.flatten().dictionary_encode()
        chunks = numbered.dictionary.to_pylist()
        found = list(map(self.known.get, chunks))
        if missing := [i for i, ids in enumerate(found) if ids is None]:
            fresh = self._new([chunks[i] for i in missing])
            for i in missing:
                found[i] = fresh[chunks[i]]
            if len(self.known) + len(fresh) <= self.remember:
                self.known |= fresh
        bounds = np.concatenate([[0], np.cumsum(np.fromiter(map(len, found), np.int64, len(found)) // 4)])
        own = pa.ListArray.from_arrays(pa.array(bounds, pa.int32()), pa.array(np.frombuffer(b"".join(found), dtype="<u4")))
        placed = own.take(numbered.indices)
        return placed.flatten().to_numpy(), placed.offsets.to_numpy()[split.offsets.to_numpy()[1:]].astype(np.int64)

    def encode_batch(self, batch: list[str]) -> list[bytes]:
        """Little-endian unsigned 32-bit ids of each text."""
        ids, ends = self.encode_column(pa.array(batch, pa.string()))
        return [part.tobytes() for part in np.split(ids, ends[:-1])] if batch else []


def encoder(tokenizer_file: str) -> ChunkEncoder:
    """One encoder a worker process, so what it remembers serves later tasks too."""
    return hold(("packing", tokenizer_file), lambda: ChunkEncoder(tokenizer_file))


def cut_pieces(df: DataFrame, tokenizer_file: str, end_id: int = 2, max_len: int = 4096, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    def make():
        enc = encoder(tokenizer_file)

        def step(batch):
            for part in slices(batch, text_col, 4 << 20):
                ids, ends = enc.encode_column(part.column(1))
                view = memoryview(np.insert(ids, ends, end_id).astype("<u4", copy=False)).cast("B")
                rows: list[tuple] = []
                at = 0
                for doc, end in zip(part.column(0).to_pylist(), (ends + np.arange(1, len(ends) + 1)).tolist(), strict=True):
                    total, start = end - at, 0
                    for n in binary_lengths(total, max_len):
                        rows.append((doc, start, n, zlib.crc32(view[4 * at : 4 * (at + n)]), total))
                        start, at = start + n, at + n
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], names=["doc_id", "start", "length", "ids_crc32", "doc_tokens"])

        return step

    make.holds = True
    return map_arrow(df.select(id_col, text_col), make, _SCHEMA)


def pack(df: DataFrame, tokenizer_file: str, end_id: int = 2, max_len: int = 4096, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row a piece: ``doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset``."""
    if max_len < 1 or max_len & (max_len - 1):
        raise ValueError("max_len must be a power of two")
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def numbered() -> DataFrame:
        pieces = materialise(cut_pieces(df, tokenizer_file, end_id, max_len, id_col, text_col), "pieces")
        bucketed = pieces.repartitionByRange(parts, F.col("length").desc(), F.xxhash64("doc_id", "start")).sortWithinPartitions(F.col("length").desc(), "doc_id", "start")
        return bucketed.withColumn("sequence_id", F.monotonically_increasing_id()).withColumn("offset", F.lit(0).cast("long"))

    return settle(numbered, "sequences")


def op7_pack_power_of_two(spark: SparkSession, sf_dir: str) -> DataFrame:
    from coupled_spark import _tokenizer_assets

    return pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))
