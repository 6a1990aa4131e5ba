"""Quality rules by weak supervision.

Each rule looks at a few counts of a text and votes good, bad, or abstains. What
EM needs from the corpus is how many documents show each pattern of votes: a
table of at most 3^rules rows, whatever the corpus. From it EM estimates every
rule's accuracy on good and on bad documents when it does vote, and the share of good
documents; the posterior of a pattern takes the place of having to pass every filter.

The texts are read once. Their counts, a few dozen bytes a document, are written
to the shared folder and serve the pattern counts and the verdicts.

Defined cases: null and empty texts have no words and fail the base rules.
Windows are compared by exact ranks, not by hashes, so texts of any length are
counted exactly. Repeated rows get equal verdicts; an empty table gives no rows
and needs no model. Other columns are not read.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from coupled_spark.llm.common import map_arrow, materialise, settle, slices, table, texts

_WORD = re.compile(r"[^\x20\x09-\x0D]+")
_BLANK = " \t\n\x0b\x0c\r"
_COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_capitals", "n_letters", "n_exclaimed", "n_bare_words", "n_stuttered")
_DROP_SYMBOLS = dict.fromkeys(map(ord, "#*$%&|<>"))

GOOD, BAD, ABSTAIN = 1, -1, 0


def repeated_cover(ids: np.ndarray, window: int = 8) -> int:
    """Positions covered by windows (a power of two long) that occur at least twice.

    Windows of 2, 4, ... are ranked from ranks of half their length, so equal
    ranks mean equal windows.
    """
    n = len(ids)
    if n <= window:
        return 0
    rank, size = ids, 1
    while size < window:
        paired = rank[: n - 2 * size + 1] * (int(rank.max()) + 1) + rank[size : n - size + 1]
        values, rank = np.unique(paired, return_inverse=True)
        if len(values) == len(paired):
            return 0
        size *= 2
    twice = np.bincount(rank)[rank] > 1
    edges = np.zeros(n + 1, dtype=np.int64)
    edges[: len(twice)] += twice
    edges[window : window + len(twice)] -= twice
    return int((np.cumsum(edges)[:n] > 0).sum())


def count_text(text: str) -> tuple[int, ...]:
    words = _WORD.findall(text)
    number = dict.fromkeys(words)
    for i, w in enumerate(number):
        number[w] = i
    ids = np.fromiter(map(number.__getitem__, words), np.int64, len(words))
    lines = [x for x in text.split("\n") if x.strip(_BLANK)]
    lower = text.lower()
    return (
        len(words),
        sum(map(len, words)),
        len(text) - len(text.translate(_DROP_SYMBOLS)),
        len(lines) - len(set(lines)),
        repeated_cover(ids),
        len(lines),
        sum(map(str.isupper, text)) if lower != text else 0,
        sum(map(str.isalpha, text)),
        text.count("!"),
        sum(not any(map(str.isalpha, w)) for w in words if not w.isalpha()),
        int(np.count_nonzero(ids[1:] == ids[:-1])),
    )


def text_counts(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    def make():
        def step(batch):
            for part in slices(batch, text_col):
                rows = [count_text(t) for t in texts(part, text_col)]
                yield pa.RecordBatch.from_arrays([part.column(0).cast(pa.int64()), *[pa.array(c, pa.int64()) for c in zip(*rows, strict=True)]], names=["doc_id", *_COUNTS])

        return step

    return map_arrow(df.select(id_col, text_col), make, "doc_id long, " + ", ".join(f"{c} long" for c in _COUNTS))


def _vote(bad: str, good: str) -> Column:
    return F.expr(f"CASE WHEN {bad} THEN {BAD} WHEN {good} THEN {GOOD} ELSE {ABSTAIN} END")


#: name: what makes the rule vote bad, and what makes it vote good; between the two it abstains
RULES = {
    "length": ("n_words < 20", "n_words >= 50"),
    "symbols": ("10 * n_symbols > n_words", "n_words > 0 and 100 * n_symbols <= n_words"),
    "word_length": ("word_chars < 3 * n_words or word_chars > 10 * n_words", "2 * word_chars >= 7 * n_words and word_chars <= 7 * n_words and n_words > 0"),
    "lines": ("10 * n_dup_lines > 2 * n_lines", "n_lines > 1 and n_dup_lines = 0"),
    "repetition": ("100 * n_repeat_words > 20 * n_words", "n_words >= 20 and n_repeat_words = 0"),
    "capitals": ("10 * n_capitals > 4 * n_letters", "n_letters > 0 and 10 * n_capitals <= n_letters"),
    "letters": ("10 * n_letters < 7 * word_chars", "word_chars > 0 and 10 * n_letters >= 9 * word_chars"),
    "bare_words": ("10 * n_bare_words > 2 * n_words", "n_words > 0 and 50 * n_bare_words <= n_words"),
    "shouting": ("10 * n_exclaimed > 2 * n_words", "n_words > 0 and 50 * n_exclaimed <= n_words"),
    "stutter": ("10 * n_stuttered > 3 * n_words", "n_words > 0 and 20 * n_stuttered <= n_words"),
}


def base_failed() -> Column:
    return F.expr("n_words < 20 or 100 * n_repeat_words > 30 * n_words")


#: Belief before any vote: good documents get good votes nearly always, bad ones trip only some rules.
RIGHT_ON_GOOD, RIGHT_ON_BAD, SHARE = 0.95, 0.3, 0.8


def estimate(patterns: np.ndarray, weights: np.ndarray, believed_votes: float = 4.0, rounds: int = 500) -> tuple[np.ndarray, np.ndarray, float]:
    """EM over vote patterns: accuracies (rule by class: good, bad), each pattern's posterior, the share of good documents.

    A rule that votes is right with one accuracy on good documents and with another on
    bad ones; abstaining says nothing. Beliefs weigh as ``believed_votes`` votes of a rule
    and as many documents, so that data soon outweigh them; they say which class is the
    good one. A rule is never taken to be surer than a thousand to one.
    """
    voted, good = patterns != ABSTAIN, patterns == GOOD
    believed = np.repeat([[RIGHT_ON_GOOD], [RIGHT_ON_BAD]], patterns.shape[1], axis=1)
    accuracy, share = believed, SHARE
    posterior = np.full(len(patterns), share)
    for _ in range(rounds):
        for_good = np.where(good, np.log(accuracy[0] / (1 - accuracy[1])), np.log((1 - accuracy[0]) / accuracy[1]))
        odds = np.log(share / (1 - share)) + (for_good * voted).sum(axis=1)
        posterior = 1 / (1 + np.exp(-np.clip(odds, -500, 500)))
        of = np.stack([posterior, 1 - posterior]) * weights
        right = np.stack([of[0] @ good, of[1] @ (voted & ~good)])
        before = accuracy
        accuracy = np.clip((right + believed_votes * believed) / (of @ voted + believed_votes), 1e-3, 1 - 1e-3)
        share = float((of[0].sum() + believed_votes * SHARE) / (weights.sum() + believed_votes))
        if np.abs(accuracy - before).max() < 1e-9:
            break
    return accuracy, posterior, share


def judge(counts: DataFrame, keep_at: float = 0.5) -> DataFrame:
    """``counts`` with ``base_failed``, ``posterior`` and ``kept``."""
    voted = counts.select("*", F.array(*[_vote(*rule) for rule in RULES.values()]).alias("votes"))
    seen = voted.groupBy("votes").agg(F.count("*").alias("n")).collect()  # 3^rules rows at most
    if not seen:
        return counts.select("*", base_failed().alias("base_failed"), F.lit(None).cast("double").alias("posterior"), F.lit(False).alias("kept"))
    seen.sort(key=lambda r: r.votes)
    _, posterior, _ = estimate(np.array([r.votes for r in seen]), np.array([r.n for r in seen], dtype=float))
    known = counts.sparkSession.createDataFrame([(r.votes, float(p)) for r, p in zip(seen, posterior, strict=True)], "votes array<int>, posterior double")
    judged = voted.join(F.broadcast(known), "votes")
    return judged.select(*counts.columns, base_failed().alias("base_failed"), "posterior", (~base_failed() & (F.col("posterior") >= keep_at)).alias("kept"))


def quality(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep_at: float = 0.5) -> DataFrame:
    return judge(materialise(text_counts(df, id_col, text_col), "quality"), keep_at)


def op2_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    columns = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "posterior"]
    return settle(lambda: quality(table(spark, sf_dir, "documents")).select(*columns), "verdicts")
