"""Byte-level BPE encoding by backtracking over an Aho-Corasick automaton.

Bytes are mapped to Latin-1 so that pyahocorasick, which works on strings, sees
one character a byte. For a piece of text the automaton lists the vocabulary
tokens at every position. The encoder walks left to right with the longest match
and backs off to the next shorter one whenever the new token is not compatible
with the one before it, or leads nowhere. Two adjacent tokens are compatible if
merging their bytes by rank would leave the seam between them intact; this is
found from the tokens' own last merges and remembered. A position from which no
compatible continuation exists is barred, so that each position is left at most
once: the time is linear in the piece. The sequence found is the very one that
merging by rank gives.

Defined cases: a null text is empty and has no ids. Texts may be of any length
(pieces are drawn one by one). Repeated rows give repeated results; an empty
table gives none; other columns are not read.
"""

from __future__ import annotations

import base64
import hashlib
from pathlib import Path

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from coupled_spark.llm.common import hold, map_arrow, slices, table, texts

_SCHEMA = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


def load_ranks(path: str) -> dict[bytes, int]:
    with Path(path).open("rb") as f:
        return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, f) if token}


class BacktrackingBPE:
    def __init__(self, ranks: dict[bytes, int], pattern: str, remember: int = 400_000):
        import ahocorasick
        import regex

        self.ranks = ranks
        self.find = regex.compile(pattern).findall
        self.token = {rank: token for token, rank in ranks.items()}
        self.automaton = ahocorasick.Automaton()
        for token, rank in ranks.items():
            self.automaton.add_word(token.decode("latin-1"), (len(token), rank))
        self.automaton.make_automaton()
        self.parts: dict[int, tuple[int, int] | None] = {}
        self.fits: dict[tuple[int, int], bool] = {}
        self.remember = remember
        self.known: dict[str, tuple[int, ...]] = {}

    def last_merge(self, rank: int) -> tuple[int, int] | None:
        """The two tokens whose merge makes this one; None for what no merge makes."""
        if rank in self.parts:
            return self.parts[rank]
        token, ranks = self.token[rank], self.ranks
        pieces = [token[i : i + 1] for i in range(len(token))]
        while len(pieces) > 2:
            best = min((ranks.get(pieces[i] + pieces[i + 1], rank), i) for i in range(len(pieces) - 1))
            if best[0] >= rank:
                break
            i = best[1]
            pieces[i : i + 2] = [pieces[i] + pieces[i + 1]]
        made = tuple(ranks.get(p, -1) for p in pieces)
        self.parts[rank] = made if len(made) == 2 and -1 not in made else None
        return self.parts[rank]

    def compatible(self, left: int, right: int) -> bool:
        """Whether merging by rank leaves the seam between two tokens intact.

        Both tokens are taken apart along the seam, the later merge first. At
        each step the pair facing each other across the seam might merge; it
        does if that merge would have come before the one just undone.
        """
        key = (left, right)
        if key in self.fits:
            return self.fits[key]
        ranks, token = self.ranks, self.token
        a, b, undone, undone_left, answer = left, right, 1 << 62, False, True
        while True:
            across = ranks.get(token[a] + token[b])
            # a merge of the same rank is done from left to right: one undone on the left came first
            if across is not None and (across < undone or across == undone and not undone_left):
                answer = False
                break
            pa_, pb_ = self.last_merge(a), self.last_merge(b)
            if pa_ is None and pb_ is None:
                break
            if pb_ is None or pa_ is not None and a > b:
                undone, undone_left, a = a, True, pa_[1]
            elif pa_ is None or b > a:
                undone, undone_left, b = b, False, pb_[0]
            else:  # equal tokens: the right one was made last
                undone, undone_left, b = b, False, pb_[0]
        self.fits[key] = answer
        if len(self.fits) > 2_000_000:
            self.fits.clear()
        return answer

    def encode_piece(self, data: bytes) -> tuple[int, ...]:
        whole = self.ranks.get(data)
        if whole is not None:
            return (whole,)
        starts: list[list[tuple[int, int]]] = [[] for _ in data]
        for end, (size, rank) in self.automaton.iter(data.decode("latin-1")):
            starts[end - size + 1].append((size, rank))
        # matches come by their ends, so each list runs from short to long: the longest is taken off its end
        out: list[int] = []
        ends = [0]
        barred = bytearray(len(data) + 1)
        todo = [list(starts[0])]
        while ends[-1] < len(data):
            options = todo[-1]
            at = ends[-1]
            while options:
                size, rank = options.pop()
                if not barred[at + size] and (not out or self.compatible(out[-1], rank)):
                    out.append(rank)
                    ends.append(at + size)
                    todo.append(list(starts[at + size]) if at + size < len(data) else [])
                    break
            else:
                if not out:
                    raise ValueError("the vocabulary has no token for a byte of this text")
                barred[at] = 1
                out.pop()
                ends.pop()
                todo.pop()
        return tuple(out)

    def encode(self, text: str) -> list[int]:
        known, ids = self.known, []
        for piece in self.find(text):
            got = known.get(piece)
            if got is None:
                got = self.encode_piece(piece.encode("utf-8"))
                if len(known) < self.remember:
                    known[piece] = got
            ids += got
        return ids

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.token.__getitem__, ids))


def codec(rank_file: str, pattern: str) -> BacktrackingBPE:
    """One codec a worker process, so what it remembers serves later tasks too."""
    return hold(("bpe", rank_file, pattern), lambda: BacktrackingBPE(load_ranks(rank_file), pattern))


def encode_texts(df: DataFrame, rank_file: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The ids of every text: ``doc_id, ids array<int>``."""

    def make():
        bpe = codec(rank_file, pattern)

        def step(batch):
            for part in slices(batch, text_col):
                yield pa.RecordBatch.from_arrays([part.column(0).cast(pa.int64()), pa.array([bpe.encode(t) for t in texts(part, text_col)], pa.list_(pa.int32()))], names=["doc_id", "ids"])

        return step

    make.holds = True
    return map_arrow(df.select(id_col, text_col), make, "doc_id long, ids array<int>")


def decode_ids(df: DataFrame, rank_file: str, pattern: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """The bytes behind every list of ids: ``doc_id, data binary``."""

    def make():
        bpe = codec(rank_file, pattern)

        def step(batch):
            return pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array([bpe.decode(x or []) for x in batch.column(1).to_pylist()], pa.binary())], names=["doc_id", "data"])

        return step

    make.holds = True
    return map_arrow(df.select(id_col, ids_col), make, "doc_id long, data binary")


def encode_digests(df: DataFrame, rank_file: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Encode and decode in one pass, returning digests of both in place of the ids."""

    def make():
        bpe = codec(rank_file, pattern)
        decimal = {rank: str(rank) for rank in bpe.token}

        def step(batch):
            for part in slices(batch, text_col):
                counts, coded, plain = [], [], []
                for text in texts(part, text_col):
                    ids = bpe.encode(text)
                    counts.append(len(ids))
                    coded.append(hashlib.sha256(",".join(map(decimal.__getitem__, ids)).encode()).hexdigest())
                    plain.append(hashlib.sha256(bpe.decode(ids)).hexdigest())
                yield pa.RecordBatch.from_arrays([part.column(0).cast(pa.int64()), pa.array(counts, pa.int64()), pa.array(coded), pa.array(plain)], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

        return step

    make.holds = True
    return map_arrow(df.select(id_col, text_col), make, _SCHEMA)


def op5_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from coupled_spark import _tokenizer_assets

    return encode_digests(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)
