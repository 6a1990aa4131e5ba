"""Language identification by Kneser-Ney character models.

Each language has an interpolated Kneser-Ney model over letters and word bounds
(order 4 by default). Only counts of the highest order are gathered, over every
learnable document; the lower orders follow from them, as they count contexts.
A gram of four symbols is one 64-bit key; the models of all languages lie in
sorted key arrays, searched in numpy, with a column of log probabilities for each
language, already interpolated. A gram that no language has backs off.

A text goes to the language of lowest cross-entropy per symbol. Its score is the
isotonic probability that this is right, given the margin to the second language
and the length. A text is rejected when that probability is low, or when its
cross-entropy is far above what its language shows at that length. Both are learned
from texts that a model has not seen: fold 1 of the known documents, scored by models
of the others; the models that score everything count all folds. Where fold 1 or the
others have no known document, the known documents themselves must do.

Bounds: no gram is dropped. Up to ``max_grams`` grams the models are built by the
driver and sent whole. Beyond, joins over the counts give every gram that the texts
hold its log probabilities, the same numbers, and the texts are read once for each
``max_grams`` of these; a text's sums of all passes meet by identifier and digest.
Memory then stays as it is, and time grows with the number of passes.
Texts move nowhere; what is shuffled are gram counts and sums, and a scored row is a
few numbers, written once so that calibration sees every document.

Defined cases: null texts and texts without a letter are ``und``, score 0 and
rejected. Null languages are not learned from. Without any learnable document all
is ``und``. Repeated rows score alike; an empty table gives no rows.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coupled_spark.llm.boosting import isotonic
from coupled_spark.llm.common import fold, map_arrow, materialise, settle, slices, table, texts

BOUND, START = 2, 1  # symbols for "between words" and "before the text"
BITS = 16
UNKNOWN = "und"

_letters: list[np.ndarray] = []


def letter_table() -> np.ndarray:
    """Symbol of each code point: itself (in 16 bits) for letters, the word bound for all else."""
    if not _letters:
        points = np.arange(0x110000, dtype=np.uint32)
        alpha = np.fromiter((chr(i).isalpha() for i in range(0x110000)), bool, 0x110000)
        symbol = (points & 0xFFFF).astype(np.uint16)
        symbol[(symbol <= BOUND) & alpha] = 3
        _letters.append(np.where(alpha, symbol, BOUND).astype(np.uint16))
    return _letters[0]


def symbols(batch: list[str], order: int) -> tuple[np.ndarray, np.ndarray]:
    """The symbols of all texts, each opened by ``order - 1`` starts, and every symbol's text number."""
    lead = "\x01" * (order - 1)
    joined = "".join(lead + t.lower().replace("\x01", " ") for t in batch)
    points = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    start = points == 1
    symbol = letter_table()[points]
    symbol[start] = START
    bound = symbol == BOUND
    keep = np.ones(len(symbol), dtype=bool)
    keep[1:] = ~(bound[1:] & bound[:-1])
    symbol, start = symbol[keep], start[keep]
    return symbol, np.cumsum(start) // (order - 1) - 1


def grams(symbol: np.ndarray, order: int) -> np.ndarray:
    """Key of the gram that ends at each position; the first positions, all starts, hold rubbish."""
    wide = symbol.astype(np.uint64)
    key = wide.copy()
    for back in range(1, order):
        key[back:] |= wide[:-back] << np.uint64(BITS * back)
    return key


def _mask(order: int) -> np.uint64:
    return np.uint64((1 << (BITS * order)) - 1)


def _find(sorted_keys: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    if not len(sorted_keys):
        return np.zeros(len(keys), dtype=np.int64), np.zeros(len(keys), dtype=bool)
    at = np.minimum(np.searchsorted(sorted_keys, keys), len(sorted_keys) - 1)
    return at, sorted_keys[at] == keys


@dataclass
class Level:
    """One order: grams with log probabilities, contexts with log back-off weights; a column a language."""

    keys: np.ndarray
    logp: np.ndarray
    contexts: np.ndarray
    weight: np.ndarray


class KneserNey:
    """One language's model, from the counts of its highest-order grams."""

    def __init__(self, keys: np.ndarray, counts: np.ndarray, order: int, alphabet: int):
        self.floor = 1.0 / (alphabet + 1)
        self.levels: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]] = {}
        by_order = {order: (keys, counts.astype(float))}
        for n in range(order - 1, 0, -1):
            suffix, times = np.unique(by_order[n + 1][0] & _mask(n), return_counts=True)
            by_order[n] = (suffix, times.astype(float))
        for n in range(1, order + 1):
            k, c = by_order[n]
            once, twice = (c == 1).sum(), (c == 2).sum()
            discount = float(np.clip(once / (once + 2 * twice), 0.1, 0.95)) if once else 0.5
            context = k >> np.uint64(BITS)
            own, first, inverse = np.unique(context, return_index=True, return_inverse=True)
            total = np.add.reduceat(c, first)
            kinds = np.diff(np.append(first, len(k)))
            weight = discount * kinds / total
            lower = self.probability(k & _mask(n - 1), n - 1) if n > 1 else np.full(len(k), self.floor)
            self.levels[n] = (k, np.maximum(c - discount, 0) / total[inverse] + weight[inverse] * lower, own, weight)

    def probability(self, keys: np.ndarray, n: int) -> np.ndarray:
        if n == 0:
            return np.full(len(keys), self.floor)
        k, p, _, _ = self.levels[n]
        at, seen = _find(k, keys)
        out = np.where(seen, p[at], 0.0)
        miss = ~seen
        if miss.any():
            out[miss] = self.backoff(keys[miss] >> np.uint64(BITS), n) * self.probability(keys[miss] & _mask(n - 1), n - 1)
        return out

    def backoff(self, contexts: np.ndarray, n: int) -> np.ndarray:
        _, _, own, weight = self.levels[n]
        at, seen = _find(own, contexts)
        return np.where(seen, weight[at], 1.0)


@dataclass
class LanguageModels:
    languages: list[str]
    order: int
    levels: list[Level]  # from order 1 up
    floor: np.ndarray

    def logp(self, keys: np.ndarray, n: int | None = None) -> np.ndarray:
        """Log probability of every gram's last symbol, a column a language."""
        n = self.order if n is None else n
        if n == 0:
            return np.broadcast_to(self.floor, (len(keys), len(self.languages)))
        level = self.levels[n - 1]
        at, seen = _find(level.keys, keys)
        out = level.logp[at] if len(level.keys) else np.zeros((len(keys), len(self.languages)), dtype=np.float32)
        miss = np.flatnonzero(~seen)
        if len(miss):
            ctx, known = _find(level.contexts, keys[miss] >> np.uint64(BITS))
            out[miss] = level.weight[ctx] * known[:, None] + self.logp(keys[miss] & _mask(n - 1), n - 1)
        return out

    def entropies(self, batch: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Cross-entropy in nats a symbol by text and language; symbols and letters of each text."""
        symbol, owner = symbols(batch, self.order)
        real = symbol != START
        keys, owner, letter = grams(symbol, self.order)[real], owner[real], symbol[real] != BOUND
        size = np.bincount(owner, minlength=len(batch))
        logp = self.logp(keys)
        total = np.stack([np.bincount(owner, logp[:, j], len(batch)) for j in range(len(self.languages))], axis=1)
        return -total / np.maximum(size, 1)[:, None], size, np.bincount(owner, letter, len(batch))


def build(counts: dict[str, tuple[np.ndarray, np.ndarray]], order: int) -> LanguageModels:
    """``counts``: sorted keys and counts of the highest order by language."""
    languages = sorted(counts)
    seen = np.unique(np.concatenate([np.unique(k & _mask(1)) for k, _ in counts.values()]))
    models = [KneserNey(*counts[x], order, len(seen)) for x in languages]
    levels = []
    for n in range(1, order + 1):
        keys = np.unique(np.concatenate([m.levels[n][0] for m in models]))
        contexts = np.unique(np.concatenate([m.levels[n][2] for m in models]))
        levels.append(Level(keys, np.log(np.stack([m.probability(keys, n) for m in models], axis=1)).astype(np.float32), contexts, np.log(np.stack([m.backoff(contexts, n) for m in models], axis=1)).astype(np.float32)))
    return LanguageModels(languages, order, levels, np.log(np.array([m.floor for m in models])).astype(np.float32))


def count_grams(rows: DataFrame, order: int) -> DataFrame:
    """``lang, part, gram, n`` over all of ``rows`` (columns text, lang and part)."""

    def make():
        def step(batch):
            for slab in slices(batch, "text", 2 << 20):
                kinds = list(zip(slab.column("lang").to_pylist(), slab.column("part").to_pylist(), strict=True))
                all_texts = texts(slab, "text")
                for lang, part in dict.fromkeys(kinds):
                    symbol, _ = symbols([t for t, kind in zip(all_texts, kinds, strict=True) if kind == (lang, part)], order)
                    keys, n = np.unique(grams(symbol, order)[symbol != START], return_counts=True)
                    yield pa.RecordBatch.from_arrays([pa.array([lang] * len(keys), pa.string()), pa.array([part] * len(keys), pa.int32()), pa.array(keys.view(np.int64)), pa.array(n, pa.int64())], names=["lang", "part", "gram", "n"])

        return step

    counted = map_arrow(rows.select("text", "lang", "part"), make, "lang string, part int, gram long, n long")
    return counted.groupBy("lang", "part", "gram").agg(F.sum("n").alias("n"))


def learn(counted: DataFrame, order: int) -> LanguageModels | None:
    """The models of all languages in the driver's memory, for counts of bounded size."""
    got = counted.toArrow()
    if not got.num_rows:
        return None
    langs, keys, n = np.array(got.column("lang").to_pylist(), dtype=object), got.column("gram").to_numpy().view(np.uint64), got.column("n").to_numpy()
    counts = {}
    for lang in set(langs):
        mine = np.flatnonzero(langs == lang)
        mine = mine[np.argsort(keys[mine])]
        counts[lang] = (keys[mine], n[mine])
    return build(counts, order)


def _distinct_grams(docs: DataFrame, text_col: str, order: int) -> DataFrame:
    """``gram``: every gram that a text holds, whatever its language."""
    plain = docs.select(F.col(text_col).alias("text"), F.lit("").alias("lang"), F.lit(0).alias("part"))
    return count_grams(plain.filter("text is not null"), order).select("gram")


def _low(key: str, n: int):
    return F.col(key).bitwiseAND(F.lit((1 << (BITS * n)) - 1)) if n < 64 // BITS else F.col(key)


def log_probabilities(counted: DataFrame, wanted: DataFrame, languages: list[str], order: int) -> DataFrame:
    """``gram, logp``: each wanted gram's log probabilities, one a language, by joins alone.

    As a seen gram's suffix is seen too, one formula serves all: the discounted share
    (nothing where the gram is new) and, by the context's weight (1 where the context
    is new), the probability of the suffix.
    """
    spark = counted.sparkSession
    numbered = spark.createDataFrame(list(enumerate(languages)), "li int, lang string")
    levels = {order: counted.join(F.broadcast(numbered), "lang").select("li", F.col("gram").alias("k"), F.col("n").alias("c"))}
    for n in range(order - 1, 0, -1):
        levels[n] = materialise(levels[n + 1].groupBy("li", _low("k", n).alias("k")).agg(F.count("*").alias("c")), "level")
    floor = 1.0 / (levels[1].select("k").distinct().count() + 1)
    lower = None
    for n in range(1, order + 1):
        once, twice = F.sum((F.col("c") == 1).cast("long")), F.sum((F.col("c") == 2).cast("long"))
        share = F.greatest(F.lit(0.1), F.least(F.lit(0.95), once / (once + 2 * twice)))
        discount = spark.createDataFrame(levels[n].groupBy("li").agg(F.when(once > 0, share).otherwise(0.5).alias("d")).collect(), "li int, d double")
        contexts = levels[n].groupBy("li", F.shiftrightunsigned("k", BITS).alias("ctx")).agg(F.sum("c").alias("total"), F.count("*").alias("kinds"))
        asked = wanted.select(_low("gram", n).alias("k")).distinct().crossJoin(F.broadcast(numbered.select("li"))).join(F.broadcast(discount), "li")
        asked = asked.withColumn("ctx", F.shiftrightunsigned("k", BITS)).join(levels[n], ["li", "k"], "left")
        asked = asked.join(F.broadcast(contexts) if n == 1 else contexts, ["li", "ctx"], "left")
        if lower is None:
            asked = asked.withColumn("below", F.lit(floor))
        else:
            asked = asked.withColumn("suffix", _low("k", n - 1)).join(lower.select("li", F.col("k").alias("suffix"), F.col("p").alias("below")), ["li", "suffix"])
        own = F.coalesce(F.greatest(F.coalesce("c", F.lit(0)) - F.col("d"), F.lit(0.0)) / F.col("total"), F.lit(0.0))
        p = own + F.coalesce(F.col("d") * F.col("kinds") / F.col("total"), F.lit(1.0)) * F.col("below")
        lower = materialise(asked.select("li", "k", p.alias("p")), "level")
    return lower.groupBy(F.col("k").alias("gram")).agg(F.array(*[F.max(F.when(F.col("li") == j, F.log("p"))).cast("float") for j in range(len(languages))]).alias("logp"))


#: Bytes of text that are scored at once.
_SCORED_BYTES = 1 << 19
_SCORED = "doc_id long, best string, entropy double, margin double, n_symbols long"


def _scored(ids: pa.Array, h: np.ndarray, size: np.ndarray, letters: np.ndarray, languages: list[str]) -> pa.RecordBatch:
    ranked = np.sort(h, axis=1)
    best = h.argmin(axis=1)
    margin = (ranked[:, 1] - ranked[:, 0]) * np.sqrt(size) if h.shape[1] > 1 else np.sqrt(size)
    named = [languages[b] if n else None for b, n in zip(best, letters, strict=True)]
    return pa.RecordBatch.from_arrays([ids.cast(pa.int64()), pa.array(named, pa.string()), pa.array(ranked[:, 0]), pa.array(margin), pa.array(size, pa.int64())], names=["doc_id", "best", "entropy", "margin", "n_symbols"])


def score_texts(df: DataFrame, models: LanguageModels, id_col: str, text_col: str) -> DataFrame:
    """``doc_id, best, entropy, margin, n_symbols``; best is null for texts without a letter."""

    def make():
        def step(batch):
            for part in slices(batch, text_col, _SCORED_BYTES):
                h, size, letters = models.entropies(texts(part, text_col))
                yield _scored(part.column(0), h, size, letters, models.languages)

        return step

    return map_arrow(df.select(id_col, text_col), make, _SCORED)


def _sums(rows: DataFrame, keys: np.ndarray, logp: np.ndarray, order: int, first: bool) -> DataFrame:
    """Sums of the log probabilities in one part of the table; the first pass alone brings what is counted once."""

    def make():
        def step(batch):
            for part in slices(batch, "text", _SCORED_BYTES):
                symbol, owner = symbols(texts(part, "text"), order)
                real = symbol != START
                gram, owner, letter = grams(symbol, order)[real], owner[real], symbol[real] != BOUND
                at, seen = _find(keys, gram)
                at, held, n = at[seen], owner[seen], part.num_rows
                total = np.stack([np.bincount(held, logp[at, j], n) for j in range(logp.shape[1])], axis=1)
                once = [np.ones(n), np.bincount(owner, minlength=n), np.bincount(owner, letter, n)] if first else [np.zeros(n)] * 3
                sums = pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * logp.shape[1]), pa.array(total.ravel()))
                yield pa.RecordBatch.from_arrays([part.column(0).cast(pa.int64()), part.column(1), sums, *[pa.array(x.astype(np.int64)) for x in once]], names=["doc_id", "digest", "sums", "rows", "size", "letters"])

        return step

    return map_arrow(rows, make, "doc_id long, digest string, sums array<double>, rows long, size long, letters long")


def score_by_parts(docs: DataFrame, counted: DataFrame, id_col: str, text_col: str, order: int, max_grams: int) -> DataFrame:
    """As ``score_texts``, for models of any size: a pass over the texts for each ``max_grams`` grams."""
    languages = sorted(r.lang for r in counted.select("lang").distinct().collect())
    wanted = materialise(_distinct_grams(docs, text_col, order), "wanted")
    passes = max(1, -(-wanted.count() // max_grams))
    part_of = F.pmod(F.xxhash64("gram"), F.lit(passes)).cast("int")
    known = materialise(log_probabilities(counted, wanted, languages, order).withColumn("part", part_of).repartitionByRange("part", "gram"), "log-probabilities")
    rows = docs.select(F.col(id_col).alias("id"), F.md5(F.col(text_col).cast("binary")).alias("digest"), F.col(text_col).alias("text"))
    found = None
    for k in range(passes):
        got = known.filter(F.col("part") == k).toArrow()
        keys = got.column("gram").to_numpy().view(np.uint64)
        logp = got.column("logp").combine_chunks().flatten().to_numpy().reshape(-1, len(languages))
        by_key = np.argsort(keys)
        sums = materialise(_sums(rows, keys[by_key], logp[by_key], order, k == 0), "sums")
        found = sums if found is None else found.unionByName(sums)
    whole = found.groupBy("doc_id", "digest").agg(F.array(*[F.sum(F.col("sums")[j]) for j in range(len(languages))]).alias("sums"), *[F.sum(c).alias(c) for c in ("rows", "size", "letters")])
    each = whole.select("doc_id", F.expr("transform(sums, x -> x / rows)").alias("sums"), F.expr("size div rows").alias("size"), "letters", F.explode(F.expr("sequence(1, rows)")))

    def make():
        def step(batch):
            total = batch.column(1).flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, len(languages))
            size = batch.column(2).to_numpy()
            return _scored(batch.column(0), -total / np.maximum(size, 1)[:, None], size, batch.column(3).to_numpy(), languages)

        return step

    return map_arrow(each.drop("col"), make, _SCORED)


_MARGIN_BIN = "cast(least(95, floor(8 * log2(1 + margin))) as int)"
_LENGTH_BIN = "cast(floor(log2(1 + n_symbols)) as int)"


def identify(docs: DataFrame, *, learn_from: DataFrame | None = None, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", order: int = 4, max_grams: int = 600_000, reject_below: float = 0.5, reject_sd: float = 6.0, slack: float = 1.5) -> DataFrame:
    """``doc_id, held_out, lang_pred, score, rejected, entropy`` for every row of ``docs``."""
    if not 2 <= order <= 64 // BITS:
        raise ValueError(f"a gram must have 2 to {64 // BITS} symbols")
    base = docs if learn_from is None else learn_from
    known = base.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.col(lang_col).alias("lang")).filter((fold("id") != 2) & F.col("lang").isNotNull())
    known = known.withColumn("part", (fold("id") == 1).cast("int"))
    held_out = (fold("doc_id") == 2).alias("held_out")
    by_part = materialise(count_grams(known.filter("text is not null"), order), "grams")
    parts = {r.part for r in by_part.select("part").distinct().collect()}
    if not parts:
        return docs.select(F.col(id_col).cast("long").alias("doc_id")).select("doc_id", held_out, F.lit(UNKNOWN).alias("lang_pred"), F.lit(0.0).alias("score"), F.lit(True).alias("rejected"), F.lit(None).cast("double").alias("entropy"))

    def scores(some: DataFrame, counted: DataFrame) -> DataFrame:
        small = counted.count() <= max_grams
        return score_texts(some, learn(counted, order), id_col, text_col) if small else score_by_parts(some, counted, id_col, text_col, order, max_grams)

    counted = materialise(by_part.groupBy("lang", "gram").agg(F.sum("n").alias("n")), "grams")
    scored = materialise(scores(docs, counted), "languages")
    truth, trial = known.select(F.col("id").alias("doc_id"), "lang").distinct(), scored
    if parts == {0, 1}:
        unseen = known.filter("part = 1").select(F.col("id").alias(id_col), F.col("text").alias(text_col))
        trial = materialise(scores(unseen, by_part.filter("part = 0").select("lang", "gram", "n")), "trial")
    judged = trial.filter("best is not null").join(truth, "doc_id").withColumn("bin", F.expr(_MARGIN_BIN)).withColumn("len", F.expr(_LENGTH_BIN))
    tally = judged.groupBy("best", "len", "bin").agg(F.count("*").alias("n"), F.sum((F.col("best") == F.col("lang")).cast("long")).alias("right"), F.sum("entropy").alias("h"), F.sum(F.col("entropy") ** 2).alias("hh")).collect()
    calibrated = np.full(96, 0.5)
    if tally:
        n = np.bincount([r.bin for r in tally], [r.n for r in tally], 96)
        right = np.bincount([r.bin for r in tally], [r.right for r in tally], 96)
        has = np.flatnonzero(n)
        calibrated = np.interp(np.arange(96), *isotonic(has.astype(float), (right[has] + 0.5) / (n[has] + 1), n[has]))
    spread: dict[tuple[str, int], np.ndarray] = {}
    for r in tally:
        spread[r.best, r.len] = spread.get((r.best, r.len), np.zeros(3)) + (r.n, r.h, r.hh)
    limits = [(lang, size, float(h / n + reject_sd * np.sqrt(max(hh / n - (h / n) ** 2, 0)) + slack)) for (lang, size), (n, h, hh) in spread.items()]
    limit = docs.sparkSession.createDataFrame(limits, "best string, len int, most double")  # languages times length bins
    at_all = limit.groupBy("best").agg(F.max("most").alias("most_at_all"))  # for lengths that no known text has
    table_of = F.array(*[F.lit(float(x)) for x in np.clip(calibrated, 0, 1)])
    out = scored.withColumn("len", F.expr(_LENGTH_BIN)).join(F.broadcast(limit), ["best", "len"], "left").join(F.broadcast(at_all), "best", "left")
    score = F.when(F.col("best").isNull(), 0.0).otherwise(F.get(table_of, F.expr(_MARGIN_BIN)))
    rejected = F.col("best").isNull() | (score < reject_below) | F.coalesce(F.col("entropy") > F.coalesce("most", "most_at_all"), F.lit(False))
    return out.select("doc_id", held_out, F.coalesce("best", F.lit(UNKNOWN)).alias("lang_pred"), score.alias("score"), rejected.alias("rejected"), "entropy")


def op3_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return settle(lambda: identify(table(spark, sf_dir, "documents").select("doc_id", "text", "lang")), "identified")
