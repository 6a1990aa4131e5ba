"""Removal of repeated substrings by prefix-free parsing.

A byte goes if a string of ``length`` bytes that covers it also starts anywhere
else in the corpus. Strings lie within documents; copies may overlap.

Parsing. A rolling hash of ``gram`` bytes runs over every document. The smallest hash
in a window of ``length`` bytes (the leftmost of equals) is the window's trigger; neighbouring windows of equal
triggers make a phrase (of at most ``length`` windows, so that periodic text has few
phrases, too). Phrases overlap by ``length - 1`` bytes, so each window lies whole in
exactly one phrase, and equal windows have equal triggers wherever they stand. The
dictionary holds the distinct phrases with their numbers of occurrences, the parse is
the list of phrases of every document.

Order. A phrase that the parse holds twice repeats whole: all its windows go, by
counts alone. For the rest, phrases of one trigger are brought together, and the
suffixes of these dictionary phrases are sorted to ``length`` bytes by doubling
ranks (suffix arrays in numpy, about a quarter of a MB of phrases at a time). As a window never
leaves its phrase, the order of the parse can settle no tie: ties are settled in the
dictionary and the parse adds how often each phrase stands in the corpus. Both
together order all windows of the corpus to ``length`` bytes,
and equal neighbours in that order are repeats. Triggers that occur once need no
text at all. A trigger with more than ``max_phrases`` different phrases does not
go to one task: its windows are counted by 128-bit digests, summed before they are
shuffled.

Triggers that occur twice are told by bitmaps of bounded size, which let a few others
through; joins read both sides from storage, so that a passage of very many documents
is split over tasks.

Defined cases: null texts are empty; texts under ``length`` bytes keep every byte.
The identifier is taken to name one text: rows that repeat identifier and text are
repeats of each other and lose what they share; rows without an identifier take no
part and keep every byte. Empty tables give no rows; other
columns are not read. Cleaned text is cut at whole characters: a character goes
only if all of its bytes do.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coupled_spark.llm.common import FILTER_PARTS, filter_bits, give_back, map_arrow, materialise, maybe_ids, only_ids, plain, settle, slices, table, utf8, with_bit
from coupled_spark.llm.shingles import mix

_rng = np.random.default_rng(20240202)
_BYTES = [_rng.integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1) for _ in range(2)]
_BASES = (0xD1342543DE82EF95, 0xAF251AF3B0F025B5)
_PLACE = np.uint64((1 << 34) - 1)  # place of a gram within a slice, below its hash
#: Bytes of text that are parsed, or of phrases that are sorted, at once.
_SLICE = 250_000
_tables: dict[int, list[np.ndarray]] = {}


def _powers(n: int) -> list[np.ndarray]:
    """For both bases, their powers and those of their inverses."""
    size = 1 << max(16, (n - 1).bit_length())
    if size not in _tables:
        made = []
        for base in _BASES:
            for b in (base, pow(base, -1, 1 << 64)):
                t = np.full(size, np.uint64(b), dtype=np.uint64)
                t[0] = 1
                made.append(np.cumprod(t, dtype=np.uint64))
        _tables.clear()
        _tables[size] = made
    return _tables[size]


class RollingHash:
    """Hashes of any substrings of one byte array, from prefix sums."""

    def __init__(self, data: np.ndarray, both: bool = True):
        tables = _powers(len(data) + 1)
        self.sums, self.down = [], []
        for k in range(2 if both else 1):
            total = np.zeros(len(data) + 1, dtype=np.uint64)
            np.cumsum(_BYTES[k][data] * tables[2 * k][: len(data)], dtype=np.uint64, out=total[1:])
            self.sums.append(total)
            self.down.append(tables[2 * k + 1])

    def of(self, lo: np.ndarray, hi: np.ndarray, k: int = 0) -> np.ndarray:
        return mix((self.sums[k][hi] - self.sums[k][lo]) * self.down[k][lo])


def sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum of every ``width`` neighbours, from minima of blocks run both ways."""
    n = len(x)
    padded = np.full(-(-n // width) * width, np.iinfo(np.uint64).max, dtype=np.uint64)
    padded[:n] = x
    blocks = padded.reshape(-1, width)
    ahead = np.minimum.accumulate(blocks, axis=1).ravel()
    back = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(back[: n - width + 1], ahead[width - 1 : n])


def parse(docs: list[bytes], length: int, gram: int) -> tuple[np.ndarray, ...]:
    """Phrases of all texts: text number, first window, number of windows, whether the trigger stands at several places, trigger, two digests."""
    data = np.frombuffer(b"".join(docs), dtype=np.uint8)
    size = np.array([len(d) for d in docs])
    base = np.cumsum(size) - size
    none = (np.zeros(0, dtype=np.int64),) * 3 + (np.zeros(0, dtype=bool),) + (np.zeros(0, dtype=np.uint64),) * 3
    if len(data) < length:
        return none
    h = RollingHash(data)
    at = np.arange(len(data) - gram + 1)
    hashes = h.of(at, at + gram)
    least = sliding_min((hashes & ~_PLACE) | at.astype(np.uint64), length - gram + 1)
    # windows that start within their text early enough to end in it
    open_ = np.zeros(len(data) + 1, dtype=np.int64)
    long_ = size >= length
    np.add.at(open_, base[long_], 1)
    np.add.at(open_, (base + size - length + 1)[long_], -1)
    starts = np.flatnonzero(np.cumsum(open_)[: len(least)] > 0)
    if not len(starts):
        return none
    place = (least[starts] & _PLACE).astype(np.int64)
    trigger = hashes[place]
    # empty texts share their base with the next text, which is the one meant
    owner = np.searchsorted(base, starts, side="right") - 1
    run = np.flatnonzero(np.concatenate([[True], (trigger[1:] != trigger[:-1]) | (starts[1:] != starts[:-1] + 1) | (owner[1:] != owner[:-1])]))
    # long runs, of periodic text, are cut into phrases of ``length`` windows
    within = np.arange(len(starts)) - np.repeat(run, np.diff(np.append(run, len(starts))))
    first = np.flatnonzero(within % length == 0)
    n = np.diff(np.append(first, len(starts)))
    lo, owner = starts[first], owner[first]
    hi = lo + n - 1 + length
    return owner, lo - base[owner], n, place[first] != place[first + n - 1], trigger[first], h.of(lo, hi), h.of(lo, hi, 1)


def phrase_table(docs: DataFrame, length: int, gram: int) -> DataFrame:
    """The parse: ``id, start, n, many, h, f1, f2`` for every phrase of ``docs`` (id, data)."""

    def make():
        def step(batch):
            for part in slices(batch, "data", _SLICE):
                ids = part.column(0).to_pylist()
                owner, start, n, many, h, f1, f2 = parse(part.column("data").to_pylist(), length, gram)
                if len(owner):
                    yield pa.RecordBatch.from_arrays([pa.array([ids[i] for i in owner], pa.int64()), pa.array(start), pa.array(n), pa.array(many), *[pa.array(x.view(np.int64)) for x in (h, f1, f2)]], names=["id", "start", "n", "many", "h", "f1", "f2"])

        return step

    return map_arrow(docs, make, "id long, start long, n long, many boolean, h long, f1 long, f2 long")


def window_ranks(data: np.ndarray, length: int) -> np.ndarray:
    """Rank of the ``length`` bytes from each position, in byte order, by doubling.

    Positions within ``length`` of the end are padded and rank as if zeros followed.
    """
    n = len(data)
    padded = np.zeros(n + 8, dtype=np.uint64)
    padded[:n] = data
    key = np.zeros(n, dtype=np.uint64)
    for k in range(8):
        key = (key << np.uint64(8)) | padded[k : k + n]
    rank = np.unique(key, return_inverse=True)[1].astype(np.int64)
    depth = 8
    while depth < length:
        step = min(depth, length - depth)
        later = np.zeros(n, dtype=np.int64)
        later[: n - step] = rank[step:] + 1
        rank = np.unique(rank * (n + 1) + later, return_inverse=True)[1].astype(np.int64)
        depth += step
    return rank


def repeats_within(phrases: list[tuple], length: int) -> list[tuple[int, int, int]]:
    """Byte ranges ``id, from, to`` of windows of single phrases that the dictionary holds elsewhere, too.

    ``phrases``: id, start, n, occurrences, bytes; all phrases of each trigger among them are there.
    """
    data = np.frombuffer(b"".join(p[4] for p in phrases), dtype=np.uint8)
    size = np.array([len(p[4]) for p in phrases])
    n = np.array([p[2] for p in phrases])
    base = np.cumsum(size) - size
    rank = window_ranks(data, length)
    of = np.repeat(np.arange(len(phrases)), n)
    within = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
    mine = rank[base[of] + within]
    order = np.argsort(mine, kind="stable")  # the corpus order of the windows
    same = mine[order][1:] == mine[order][:-1]
    twice = np.zeros(len(mine), dtype=bool)
    twice[order[1:][same]] = True
    twice[order[:-1][same]] = True
    once = np.array([p[3] for p in phrases]) == 1
    hit = np.flatnonzero(twice & once[of])
    return _ranges(hit, of, within, phrases, length)


def _ranges(hit: np.ndarray, of: np.ndarray, within: np.ndarray, phrases: list[tuple], length: int) -> list[tuple[int, int, int]]:
    if not len(hit):
        return []
    cut = np.flatnonzero(np.concatenate([[True], (hit[1:] != hit[:-1] + 1) | (of[hit[1:]] != of[hit[:-1]])]))
    last = np.append(cut[1:], len(hit)) - 1
    out = []
    for a, b in zip(hit[cut], hit[last], strict=True):
        p = phrases[of[a]]
        out.append((p[0], p[1] + int(within[a]), p[1] + int(within[b]) + length))
    return out


_TEXT = "h long, id long, start long, n long, occurrences long, data binary"
_RANGE = "id long, from long, to long"


def fetch_phrases(docs: DataFrame, wanted: DataFrame, length: int) -> DataFrame:
    """The bytes of the ``wanted`` phrases (h, id, start, n, occurrences)."""
    grouped = wanted.groupBy("id").agg(F.collect_list(F.struct("h", "start", "n", "occurrences")).alias("phrases"))
    near = only_ids(docs, wanted.select("id").distinct()).join(grouped, "id").select("id", "data", "phrases")

    def make():
        def step(batch):
            for part in slices(batch, "data", 4 << 20):
                rows = []
                for rid, data, phrases in zip(part.column("id").to_pylist(), part.column("data").to_pylist(), part.column("phrases").to_pylist(), strict=True):
                    rows += [(p["h"], rid, p["start"], p["n"], p["occurrences"], data[p["start"] : p["start"] + p["n"] - 1 + length]) for p in phrases]
                a = list(zip(*rows, strict=True))
                yield pa.RecordBatch.from_arrays([*[pa.array(c, pa.int64()) for c in a[:5]], pa.array(a[5], pa.binary())], names=["h", "id", "start", "n", "occurrences", "data"])

        return step

    return map_arrow(near, make, _TEXT)


def sort_dictionary(texts: DataFrame, length: int, bucket_bytes: int = _SLICE) -> DataFrame:
    """Repeated ranges among phrases brought together by trigger; whole triggers fill a bucket."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        size, at = 0, None

        def flush():
            out = repeats_within(held, length)
            a = list(zip(*out, strict=True)) or [[], [], []]
            return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in a], names=["id", "from", "to"])

        for batch in batches:
            for part in slices(batch, "data"):
                for h, *phrase in zip(*[c.to_pylist() for c in part.columns], strict=True):
                    if h != at and size >= bucket_bytes:
                        yield flush()
                        held, size = [], 0
                    at = h
                    held.append(tuple(phrase))
                    size += len(phrase[4])
        if held:
            yield flush()
        held = []
        give_back()

    return texts.repartition("h").sortWithinPartitions("h").mapInArrow(run, _RANGE)


def count_windows(texts: DataFrame, length: int) -> DataFrame:
    """Repeated ranges by counting window digests: for triggers with too many phrases for one task."""

    def make():
        def step(batch):
            for h, rid, start, n, occurrences, data in zip(*[c.to_pylist() for c in batch.columns], strict=True):
                roll = RollingHash(np.frombuffer(data, dtype=np.uint8))
                at = np.arange(n)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(n, rid)), pa.array(start + at), *[pa.array(roll.of(at, at + length, k).view(np.int64)) for k in (0, 1)], pa.array(np.full(n, occurrences == 1))], names=["id", "start", "w1", "w2", "single"])

        return step

    windows = materialise(map_arrow(texts, make, "id long, start long, w1 long, w2 long, single boolean"), "windows")
    twice = windows.groupBy("w1", "w2").agg(F.count("*").alias("c")).filter("c > 1").select("w1", "w2")
    return windows.filter("single").join(twice, ["w1", "w2"]).select("id", F.col("start").alias("from"), (F.col("start") + length).alias("to"))


def _repeated_only(parse: DataFrame, part_bits: int = 1 << 27) -> DataFrame:
    """Phrases whose trigger stands in the corpus twice, and a few more."""
    places = F.sum(F.when(F.col("many"), 2).otherwise(1))
    bits = filter_bits(parse.count())
    cell = F.pmod(F.xxhash64("h"), F.lit(bits)) + 1
    if bits > FILTER_PARTS * part_bits:
        twice = materialise(parse.groupBy("h").agg(places.alias("c")).filter("c > 1").select("h"), "triggers")
        return parse.join(twice, "h")
    crowded = parse.groupBy(cell.alias("c")).agg(places.alias("hits")).filter("hits > 1")
    bitmaps = materialise(crowded.groupBy(F.expr("bitmap_bucket_number(c)").alias("bucket")).agg(F.expr("bitmap_construct_agg(bitmap_bit_position(c))").alias("bitmap")), "triggers")
    return with_bit(parse, bitmaps, cell, bits, part_bits, "__twice").filter("__twice").drop("__twice")


def repeated_ranges(docs: DataFrame, length: int = 400, gram: int = 32, max_phrases: int = 8_000) -> DataFrame:
    """Byte ranges ``id, from, to`` to remove (they may overlap), from ``docs`` (id, data)."""
    occurrences = settle(lambda: _repeated_only(materialise(phrase_table(docs, length, gram), "parse")), "repeated")
    key = ["h", "f1", "f2", "n"]
    dictionary = materialise(occurrences.groupBy(*key).agg(F.count("*").alias("occurrences"), F.max("many").alias("many"), F.min(F.struct("id", "start")).alias("first")), "dictionary")

    often = materialise(dictionary.filter("occurrences > 1").select(*key), "often")
    whole = occurrences.join(often, key).select("id", F.col("start").alias("from"), (F.col("start") + F.col("n") - 1 + length).alias("to"))

    kinds = dictionary.groupBy("h").agg(F.count("*").alias("phrases"), F.min("occurrences").alias("fewest"), F.max("many").alias("many")).filter("(phrases > 1 or many) and fewest = 1").select("h", "phrases")
    kinds = materialise(kinds, "kinds")
    wanted = dictionary.join(kinds, "h").select("h", F.col("first.id").alias("id"), F.col("first.start").alias("start"), "n", "occurrences", (F.col("phrases") > max_phrases).alias("hot"))
    wanted = materialise(wanted, "wanted")
    out = whole.unionByName(sort_dictionary(fetch_phrases(docs, wanted.filter("not hot").drop("hot"), length), length))
    if wanted.filter("hot").head(1):
        out = out.unionByName(count_windows(fetch_phrases(docs, wanted.filter("hot").drop("hot"), length), length))
    return out


def merge_ranges(ranges: list[dict]) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for lo, hi in sorted((r["from"], r["to"]) for r in ranges):
        if out and lo <= out[-1][1]:
            out[-1][1] = max(out[-1][1], hi)
        else:
            out.append([lo, hi])
    return [(a, b) for a, b in out]


def keep_bytes(data: bytes, spans: list[tuple[int, int]]) -> bytes:
    kept, at = [], 0
    for lo, hi in spans:
        kept.append(data[at:lo])
        at = hi
    return b"".join([*kept, data[at:]])


def keep_characters(data: bytes, spans: list[tuple[int, int]]) -> str:
    """What stays of a text when only whole characters go."""
    inner = []
    for lo, hi in spans:
        while lo < hi and data[lo] & 0xC0 == 0x80:
            lo += 1
        while hi > lo and hi < len(data) and data[hi] & 0xC0 == 0x80:
            hi -= 1
        inner.append((lo, hi))
    return keep_bytes(data, inner).decode("utf-8")


def spans_found(docs: DataFrame, length: int = 400, gram: int = 32, max_phrases: int = 8_000) -> DataFrame:
    """``range_id, ranges`` of the identifiers in ``docs`` (id, data) that lose something."""

    def ranges() -> DataFrame:
        found = repeated_ranges(docs.filter("id is not null"), length, gram, max_phrases)
        return found.distinct().groupBy(F.col("id").alias("range_id")).agg(F.collect_list(F.struct("from", "to")).alias("ranges"))

    return settle(ranges, "ranges")


def with_ranges(rows: DataFrame, found: DataFrame) -> tuple[DataFrame, DataFrame]:
    """``rows`` (id and others) that may lose something, with their ``ranges``, and those that surely do not.

    The latter stay where they are.
    """
    tested = maybe_ids(rows, found.select(F.col("range_id").alias("id")), "id")
    none = F.array().cast("array<struct<from:bigint,to:bigint>>")
    near = tested.filter("__maybe").join(found, F.col("id") == F.col("range_id"), "left").select(*rows.columns, F.coalesce("ranges", none).alias("ranges"))
    return near, tested.filter("not __maybe").select(*rows.columns)


def remove_digests(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", *, length: int = 400, gram: int = 32, max_phrases: int = 8_000) -> DataFrame:
    """``doc_id, n_bytes, n_removed, n_spans, kept_sha256`` of every document."""
    docs = df.select(F.col(id_col).cast("long").alias("id"), utf8(F.col(text_col)).alias("data"))
    near, others = with_ranges(docs, spans_found(docs, length, gram, max_phrases))
    none = F.array().cast("array<struct<from:bigint,to:bigint>>")
    marked = near.unionByName(others.withColumn("ranges", none))

    def make():
        def step(batch):
            rows = []
            for part in slices(batch, "data", 4 << 20):
                for rid, data, ranges in zip(part.column("id").to_pylist(), part.column("data").to_pylist(), part.column("ranges").to_pylist(), strict=True):
                    spans = merge_ranges(ranges)
                    rows.append((rid, len(data), sum(b - a for a, b in spans), len(spans), hashlib.sha256(keep_bytes(data, spans)).hexdigest()))
            a = list(zip(*rows, strict=True))
            return pa.RecordBatch.from_arrays([*[pa.array(c, pa.int64()) for c in a[:4]], pa.array(a[4])], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

        return step

    return map_arrow(marked, make, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def remove_repeats(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", *, length: int = 400, gram: int = 32, max_phrases: int = 8_000) -> DataFrame:
    """``df`` with repeated substrings cut from its texts, at whole characters; null texts stay null."""
    number, text = F.col(id_col).cast("long").alias("id"), F.col("row")[text_col]
    found = spans_found(df.select(number, utf8(F.col(text_col)).alias("data")), length, gram, max_phrases)
    near, others = with_ranges(df.select(number, F.struct(*plain(df.columns)).alias("row")), found)

    # text by text, and without pandas: workers outlive the stage
    @F.arrow_udf("string")
    def cut(data: pa.Array, ranges: pa.Array) -> pa.Array:
        out = pa.array((keep_characters(d.as_py(), merge_ranges(r.as_py())) for d, r in zip(data, ranges, strict=True)), pa.string())
        give_back()
        return out

    left = F.when(text.isNotNull(), cut(utf8(text), F.col("ranges")))
    shorter = near.select(*[left.alias(c) if c == text_col else F.col("row")[c].alias(c) for c in df.columns])
    return shorter.unionByName(others.select(*[F.col("row")[c].alias(c) for c in df.columns]))


def op6_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return settle(lambda: remove_digests(table(spark, sf_dir, "documents")), "cut")


# bytes as hexadecimal digits, two a byte; windows are compared by MD5
ORACLE = """
WITH d AS (
  SELECT doc_id, lower(hex(encode(coalesce(text, '')))) AS h, octet_length(encode(coalesce(text, ''))) AS n FROM documents
), b AS (
  SELECT doc_id, n, 256 * q AS base, substr(h, 512 * q + 1, 1312) AS part FROM (SELECT doc_id, h, n, unnest(range(0, (n - 400) // 256 + 1)) AS q FROM d WHERE n >= 400)
), w AS (
  SELECT doc_id, base + j AS k, md5(substr(part, 2 * j + 1, 800)) AS m FROM (SELECT doc_id, base, part, unnest(range(0, least(256, n - 399 - base))) AS j FROM b)
), c AS (
  SELECT doc_id, k FROM w WHERE m IN (SELECT m FROM w GROUP BY m HAVING count(*) > 1)
), g AS (
  SELECT doc_id, k, CASE WHEN k <= lag(k) OVER o + 400 THEN 0 ELSE 1 END AS fresh FROM c WINDOW o AS (PARTITION BY doc_id ORDER BY k)
), r AS (
  SELECT doc_id, run, min(k) AS lo, max(k) + 400 AS hi FROM (SELECT doc_id, k, sum(fresh) OVER (PARTITION BY doc_id ORDER BY k) AS run FROM g) GROUP BY doc_id, run
), kept AS (
  SELECT r.doc_id, lo, substr(h, 2 * coalesce(lag(hi) OVER o, 0) + 1, 2 * (lo - coalesce(lag(hi) OVER o, 0))) AS piece FROM r JOIN d ON d.doc_id = r.doc_id WINDOW o AS (PARTITION BY r.doc_id ORDER BY lo)
), sums AS (
  SELECT doc_id, sum(hi - lo) AS gone, count(*) AS runs, max(hi) AS last FROM r GROUP BY doc_id
), joined AS (
  SELECT doc_id, string_agg(piece, '' ORDER BY lo) AS pieces FROM kept GROUP BY doc_id
)
SELECT d.doc_id, n::BIGINT AS n_bytes, coalesce(gone, 0)::BIGINT AS n_removed, coalesce(runs, 0)::BIGINT AS n_spans,
       sha256(unhex(CASE WHEN gone IS NULL THEN h ELSE pieces || substr(h, 2 * last + 1) END)) AS kept_sha256
FROM d LEFT JOIN sums ON d.doc_id = sums.doc_id LEFT JOIN joined ON d.doc_id = joined.doc_id
"""
