"""Exact Jaccard join of shingle sets in metric space.

The distance is one minus the Jaccard similarity, a metric; documents link within
``radius`` = 1 - ``similarity``. Equal sets are first folded into one member.

Pivots. Every set puts its shingles in one global order (frequent ones last) and
shows its first |x| - ceil(s|x|) + 1. Two linked sets show a common shingle, so
of the documents that show a shingle the smallest identifier becomes a pivot and
the others fall into its region; sets that share no shown shingle are further
apart than the radius and never meet. The order is exact whatever is thought
frequent; a hash-sampled sixteenth of the documents tells, and at most
``max_frequent`` shingles are listed (a bound on what is sent to tasks).

Regions. Within a pivot's region, parity signatures of about a bit a shingle prove
most members further apart than the radius; what they leave connected makes the
regions whose whole sets are joined. A region's first pivot measures all members;
those within the radius hang on it. If more than a few are left over, further pivots
are drawn from them and the region falls into Voronoi cells: a set goes to its nearest
pivot's cell and, at a boundary, to each whose distance exceeds the nearest by at most
twice the radius. Cells are joined in the same way, recursively, until they are small
or dense (all of them near all pivots). There each member left over is a pivot in
turn and meets only members inside its triangle-inequality window, |d(x,p) - d(y,p)| <=
radius, of a fitting size, not yet in its component and not proved too far by their
parity signatures. A region of more than
``max_region`` members is split into cells by tasks of their own, cells that are still
large again with fresh pivots; where boundaries would copy too much, the
region is dense: its blocks are joined one by one around shared pivots, and what
stays outside its largest component then meets every block.

Defined cases: null and empty texts, or texts of blanks, have the empty set and
are their own component. A text of fewer words than a shingle has one shingle.
Rows that repeat an identifier count as one document of that identifier. Empty
tables give no rows; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coupled_spark.llm.common import give_back, map_arrow, materialise, only_ids, settle, slices, table, utf8
from coupled_spark.llm.components import connected_components
from coupled_spark.llm.shingles import set_digest, shingle_sets


#: Bytes of text whose shingles are made at once.
_SLICE = 250_000


def shown(n: int, percent: int) -> int:
    """How many shingles of a set of ``n`` must be shown for a similarity of ``percent``."""
    return n - -(-percent * n // 100) + 1 if n else 0


def in_order(s: np.ndarray, frequent: np.ndarray) -> np.ndarray:
    if not len(frequent) or not len(s):
        return s
    often = frequent[np.minimum(np.searchsorted(frequent, s), len(frequent) - 1)] == s
    return np.concatenate([s[~often], s[often]])


def signature(s: np.ndarray) -> bytes:
    """Parity of the set's members in each of about |s| cells, as bits.

    Two signatures of equal width differ in no more bits than their sets do in
    members; a signature is narrowed by folding its halves together.
    """
    cells = 1 << max(6, (max(1, len(s)) - 1).bit_length())
    odd = np.bincount((s & np.uint64(cells - 1)).astype(np.int64), minlength=cells) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").tobytes()


def _fold(words: np.ndarray) -> np.ndarray:
    half = words.shape[-1] // 2
    return words[..., :half] ^ words[..., half:]


def maybe_linked(ids: list[int], n: list[int], sigs: list[bytes], percent: int) -> list[tuple[int, int]]:
    """Pairs that connect what signatures do not prove to be further apart than the radius.

    A search spreads from each member not reached yet over all that may link; of
    sets close in size the signatures are as wide, or one twice as wide as the other.
    """
    size = np.array(n)
    width = np.array([len(x) // 8 for x in sigs])
    place = np.zeros(len(ids), dtype=np.int64)
    rows: dict[int, np.ndarray] = {}
    who: dict[int, np.ndarray] = {}
    for w in np.unique(width):
        who[w] = np.flatnonzero(width == w)
        rows[w] = np.frombuffer(b"".join(sigs[i] for i in who[w]), dtype=np.uint64).reshape(-1, w)
        place[who[w]] = np.arange(len(who[w]))
    folded = {w: _fold(r) for w, r in rows.items() if w > 1}
    waiting = {w: np.ones(len(who[w]), dtype=bool) for w in rows}
    out = []
    for first in sorted(range(len(ids)), key=lambda i: ids[i]):
        if not waiting[width[first]][place[first]]:
            continue
        waiting[width[first]][place[first]] = False
        todo = [first]
        while todo:
            v = todo.pop()
            w = width[v]
            mine = rows[w][place[v]]
            for other, against, own in ((w, rows, mine), (2 * w, folded, mine), (w // 2, rows, folded[w][place[v]] if w > 1 else mine)):
                if other not in rows or other < 1 or other == w and against is folded:
                    continue
                left = np.flatnonzero(waiting[other])
                if not len(left):
                    continue
                total = size[who[other][left]] + size[v]
                apart = np.bitwise_count(against[other][left] ^ own).sum(axis=1)
                near = left[(100 + percent) * apart.astype(np.int64) <= (100 - percent) * total]
                waiting[other][near] = False
                for i in who[other][near]:
                    out.append((ids[first], ids[i]))
                    todo.append(int(i))
    return out


def _slices(batch: pa.RecordBatch) -> Iterator[tuple[pa.Array, list[bytes]]]:
    for part in slices(batch, batch.schema.names[1], _SLICE):
        yield part.column(0).cast(pa.int64()), part.column(1).to_pylist()


def frequent_shingles(docs: DataFrame, shingle: int, max_frequent: int, sample: int = 16, least: int = 4) -> np.ndarray:
    """Shingles that at least ``least`` documents of a hash sample hold, the commonest first to be listed."""

    def make():
        def step(batch):
            for _, data in _slices(batch):
                keys, n = np.unique(np.concatenate(shingle_sets(data, shingle)), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(n, pa.int64())], names=["token", "n"])

        return step

    sampled = docs.filter(F.pmod(F.xxhash64("id"), F.lit(sample)) == 0)
    counted = map_arrow(sampled, make, "token long, n long").groupBy("token").agg(F.sum("n").alias("n")).filter(F.col("n") >= least)
    got = counted.orderBy(F.col("n").desc(), "token").limit(max_frequent).select("token").toArrow()
    return np.sort(got.column("token").to_numpy().view(np.uint64))


def show_sets(docs: DataFrame, shingle: int, percent: int, frequent: np.ndarray) -> DataFrame:
    """``id, n, a, b, tokens, sig``: size, digest, shown shingles and parity signature of every document."""

    def make():
        def step(batch):
            for ids, data in _slices(batch):
                sets = shingle_sets(data, shingle)
                digests = [set_digest(s) for s in sets]
                first = [in_order(s, frequent)[: shown(len(s), percent)] for s in sets]
                offsets = np.cumsum([0] + [len(f) for f in first])
                tokens = pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(np.concatenate(first).view(np.int64)))
                yield pa.RecordBatch.from_arrays([ids, pa.array([len(s) for s in sets], pa.int64()), pa.array([d[0] for d in digests], pa.int64()), pa.array([d[1] for d in digests], pa.int64()), tokens, pa.array([signature(s) for s in sets], pa.binary())], names=["id", "n", "a", "b", "tokens", "sig"])

        return step

    return map_arrow(docs, make, "id long, n long, a long, b long, tokens array<long>, sig binary")


def full_sets(docs: DataFrame, shingle: int) -> DataFrame:
    """``id, shingles``: the whole set of every document, packed."""

    def make():
        def step(batch):
            for ids, data in _slices(batch):
                yield pa.RecordBatch.from_arrays([ids, pa.array([s.tobytes() for s in shingle_sets(data, shingle)], pa.binary())], names=["id", "shingles"])

        return step

    return map_arrow(docs, make, "id long, shingles binary")


class Region:
    """The exact join of one region's members, by pivots, their Voronoi cells and triangle-inequality windows."""

    def __init__(self, ids: list[int], sets: list[np.ndarray], labels: list[int], percent: int, leaf: int = 16, pivots: int = 8):
        self.leaf, self.pivots, self.radius = leaf, pivots, 1 - percent / 100 + 1e-9
        order = sorted(range(len(ids)), key=lambda i: ids[i])
        self.ids, self.sets, self.percent = [ids[i] for i in order], [sets[i] for i in order], percent
        self.size = np.array([len(s) for s in self.sets])
        self.bounds = np.concatenate([[0], np.cumsum(self.size)])
        self.tokens = np.concatenate(self.sets)
        known: dict[int, int] = {}
        self.group = np.array([known.setdefault(labels[i], k) for k, i in enumerate(order)])
        self.bits: np.ndarray | None = None

    def signatures(self) -> np.ndarray:
        """Parity signatures of one width for all members, about four bits a shingle of the median set."""
        cells = 1 << max(6, int(4 * np.median(self.size)).bit_length())
        out = np.zeros((len(self.sets), cells // 64), dtype=np.uint64)
        each = max(1, (1 << 20) // cells)
        for lo in range(0, len(self.sets), each):
            n = min(each, len(self.sets) - lo)
            flat = self.tokens[self.bounds[lo] : self.bounds[lo + n]] & np.uint64(cells - 1)
            rows = np.repeat(np.arange(n), self.size[lo : lo + n])
            odd = np.bincount(rows * cells + flat.astype(np.int64), minlength=n * cells) & 1
            out[lo : lo + n] = np.packbits(odd.astype(np.uint8).reshape(n, cells), axis=1, bitorder="little").view(np.uint64)
        return out

    def maybe_near(self, p: int, members: np.ndarray) -> np.ndarray:
        """Those of ``members`` whose signatures do not prove them further from ``p`` than the radius."""
        if self.bits is None:
            self.bits = self.signatures()
        apart = np.bitwise_count(self.bits[members] ^ self.bits[p]).sum(axis=1, dtype=np.int64)
        return members[(100 + self.percent) * apart <= (100 - self.percent) * (self.size[members] + self.size[p])]

    def overlaps(self, p: int, members: np.ndarray) -> np.ndarray:
        mine = self.sets[p]
        if len(members) == len(self.ids):
            flat = self.tokens
        else:
            flat = np.concatenate([self.sets[i] for i in members])
        hit = mine[np.minimum(np.searchsorted(mine, flat), len(mine) - 1)] == flat
        ends = np.cumsum(self.size[members])
        total = np.concatenate([[0], np.cumsum(hit)])
        return total[ends] - total[ends - self.size[members]]

    def meet(self, p: int, members: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Distances of ``members`` from ``p``, and which of them link with it: these join its component."""
        both = self.overlaps(p, members)
        union = self.size[members] + self.size[p] - both
        linked = 100 * both >= self.percent * union
        for i in members[linked]:
            if self.group[i] != self.group[p]:
                self.found.append((self.ids[p], self.ids[i]))
                self.group[self.group == self.group[i]] = self.group[p]
        return 1 - both / union, linked

    def links(self) -> list[tuple[int, int]]:
        """Links that join components: at most one fewer than members."""
        self.found: list[tuple[int, int]] = []
        cells = [np.arange(len(self.ids))]
        while cells:
            cells += self.join(cells.pop())
        return self.found

    def join(self, cell: np.ndarray) -> list[np.ndarray]:
        """Join one cell, or split it: then its own cells are returned."""
        near, linked = self.meet(cell[0], cell)
        left = np.flatnonzero(~linked)
        if len(left) > self.leaf:
            drawn = cell[left[:: -(-len(left) // self.pivots)]]
            apart = np.stack([near, *[self.meet(p, cell)[0] for p in drawn]])
            least = apart.min(axis=0)
            inside = (apart <= least + 2 * self.radius) & (apart < 1)
            # the neighbours of a set far from all pivots may be far from them, too
            inside = np.vstack([inside, least >= 1 - 2 * self.radius])
            size = inside.sum(axis=1)
            if size.max() <= 0.9 * len(cell) and size.sum() <= 2 * len(cell):
                return [cell[row] for row in inside if row.sum() > 1]
        for i in left:
            p = cell[i]
            fits = (100 * self.size[cell] >= self.percent * self.size[p]) & (100 * self.size[p] >= self.percent * self.size[cell])
            members = cell[fits & (np.abs(near - near[i]) <= self.radius) & (self.group[cell] != self.group[p])]
            if len(members) > self.leaf:
                members = self.maybe_near(p, members)
            if len(members):
                self.meet(p, members)
        return []


def stream_groups(df: DataFrame, key: str, work: Callable[[int, list[tuple]], list[tuple]], schema: str, names: list[str]) -> DataFrame:
    """Shuffle by ``key`` and hand each key's rows to ``work``, one key at a time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        at = None
        for batch in batches:
            out = []
            for lo in range(0, batch.num_rows, 512):
                for row in zip(*[c.to_pylist() for c in batch.slice(lo, 512).columns], strict=True):
                    if row[0] != at and held:
                        out += work(at, held)
                        held = []
                    at = row[0]
                    held.append(row[1:])
            if out:
                yield _rows(out, names)
        if held and (out := work(at, held)):
            yield _rows(out, names)
        held.clear()
        give_back()

    return df.repartition(key).sortWithinPartitions(key).mapInArrow(run, schema)


def _rows(rows: list[tuple], names: list[str]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], names=names)


def _distance(a: np.ndarray, b: np.ndarray) -> float:
    both = int((b[np.minimum(np.searchsorted(b, a), len(b) - 1)] == a).sum())
    return 1 - both / (len(a) + len(b) - both)


def _sizes(regions: DataFrame, max_region: int) -> DataFrame:
    return regions.groupBy("region").agg(F.count("*").alias("members")).filter(F.col("members") > max_region)


def split_voronoi(regions: DataFrame, sets: DataFrame, percent: int, max_region: int, depth: int = 0, pivots: int = 16) -> DataFrame:
    """Voronoi cells ``region, parent, id`` of large regions (``region, id, members``).

    Pivots are drawn by hash, others at each depth. Members are dealt over salted tasks that each see the
    region's few pivots; a member goes to its nearest pivot's cell and, at a
    boundary, to all others within twice the radius of the nearest.
    """
    radius = 1 - percent / 100
    drawn = F.pmod(F.xxhash64("id", F.lit(10 + depth)), F.greatest(F.lit(1), F.floor(F.col("members") / pivots).cast("long"))) == 0
    held = regions.withColumn("salts", F.ceil(F.col("members") / max_region)).withColumn("draw", drawn).join(sets, "id")
    centres = held.filter("draw").select("region", "id", "shingles", F.explode(F.sequence(F.lit(0).cast("long"), F.col("salts") - 1)).alias("salt"), F.lit(True).alias("pivot"))
    members = held.select("region", "id", "shingles", F.pmod(F.xxhash64("id"), F.col("salts")).alias("salt"), F.lit(False).alias("pivot"))
    keyed = centres.unionByName(members).select(F.xxhash64("region", "salt").alias("task"), "region", "id", "shingles", "pivot")

    def work(_, rows):
        by_region: dict[int, list[tuple]] = {}
        for row in rows:
            by_region.setdefault(row[0], []).append(row)
        out = []
        for region, mine in by_region.items():
            near = sorted((r[1], np.frombuffer(r[2], dtype=np.uint64)) for r in mine if r[3])
            for _, rid, packed, is_pivot in mine:
                if is_pivot:
                    continue
                s = np.frombuffer(packed, dtype=np.uint64)
                d = [_distance(s, c) for _, c in near]
                nearest = min(d, default=1.0)
                out += [(_cell_id(region, pid), region, rid) for (pid, _), x in zip(near, d, strict=True) if x < 1 and x <= nearest + 2 * radius + 1e-9]
                # the neighbours of a document far from all pivots may be far from them, too
                if nearest >= 1 - 2 * radius - 1e-9:
                    out.append((_cell_id(region, -1), region, rid))
        return out

    return stream_groups(keyed, "task", work, "region long, parent long, id long", ["region", "parent", "id"])


def _cell_id(region: int, pivot: int) -> int:
    import xxhash

    return xxhash.xxh64_intdigest(f"{region}/{pivot}") - (1 << 63)


def _links_of(rows: list[tuple], percent: int) -> list[tuple[int, int]]:
    seen = {r[0]: r for r in rows}  # a pivot may also be a member of a task
    rows = list(seen.values())
    return Region([r[0] for r in rows], [np.frombuffer(r[2], dtype=np.uint64) for r in rows], [r[1] for r in rows], percent).links()


def block_links(regions: DataFrame, sets: DataFrame, percent: int, max_region: int, pivots: int = 16) -> DataFrame:
    """Links of regions (``region, id, members``) too dense for cells: by blocks, exactly.

    Blocks of a region share its pivots and are joined one by one. Members of the
    region's largest component need not meet each other again; the few others then
    meet every block.
    """
    half = max(1, max_region // 2)
    placed = regions.withColumn("blocks", F.ceil(F.col("members") / half)).withColumn("block", F.pmod(F.xxhash64("id", F.lit(2)), F.col("blocks")))
    drawn = F.pmod(F.xxhash64("id", F.lit(1)), F.greatest(F.lit(1), F.floor(F.col("members") / pivots).cast("long"))) == 0
    shared = placed.filter(drawn).withColumn("block", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)))
    keyed = placed.unionByName(shared).select(F.xxhash64("region", "block").alias("task"), "id", F.col("id").alias("label")).distinct()
    first = materialise(stream_groups(keyed.join(sets, "id").select("task", "id", "label", "shingles"), "task", lambda _, rows: _links_of(rows, percent), "x long, y long", ["x", "y"]), "blocks")

    found = connected_components(first, "x", "y")
    labelled = placed.join(found, placed["id"] == found["node"], "left").withColumn("label", F.coalesce("component", "id"))
    main = labelled.groupBy("region", "label").agg(F.count("*").alias("n")).groupBy("region").agg(F.max_by("label", F.struct("n", "label")).alias("main"))
    labelled = materialise(labelled.join(main, "region").select("region", "id", "block", "blocks", "label", (F.col("label") != F.col("main")).alias("loose")), "labelled")
    loose = labelled.filter("loose")
    counts = loose.groupBy("region").agg(F.ceil(F.count("*") / half).alias("parts"))
    loose = loose.join(counts, "region").withColumn("part", F.pmod(F.xxhash64("id", F.lit(3)), F.col("parts")))
    every_block = loose.withColumn("block", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)))
    every_part = labelled.join(counts, "region").withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)))
    meet = every_block.select("region", "block", "part", "id", "label").unionByName(every_part.select("region", "block", "part", "id", "label")).distinct()
    keyed = meet.select(F.xxhash64("region", "block", "part").alias("task"), "id", "label")
    second = stream_groups(keyed.join(sets, "id").select("task", "id", "label", "shingles"), "task", lambda _, rows: _links_of(rows, percent), "x long, y long", ["x", "y"])
    return first.unionByName(second)


def join_regions(regions: DataFrame, sets: DataFrame, percent: int, max_region: int, depth: int = 0, deepest: int = 8) -> DataFrame:
    """Links ``x, y`` that join components within the regions (``region, id``); large cells of large regions are split again."""

    def whole(some: DataFrame) -> DataFrame:
        rows = some.select("region", "id", F.col("id").alias("label")).join(sets, "id").select("region", "id", "label", "shingles")
        return stream_groups(rows, "region", lambda _, rows: _links_of(rows, percent), "x long, y long", ["x", "y"])

    sizes = materialise(_sizes(regions, max_region), "sizes")
    if not sizes.head(1):
        return whole(regions)
    small = regions.join(sizes, "region", "left_anti").select("region", "id")
    large = materialise(regions.select("region", "id").join(sizes, "region"), "large")
    cells = materialise(split_voronoi(large, sets, percent, max_region, depth), "cells")
    # cells help where boundaries copy little and each is smaller than the region; a dense region is left whole
    sums = cells.groupBy("parent", "region").agg(F.count("*").alias("n")).groupBy("parent").agg(F.sum("n").alias("copies"), F.max("n").alias("most"))
    fine = sizes.join(sums, sizes["region"] == sums["parent"]).filter((F.col("copies") <= 2 * F.col("members")) & (F.col("most") <= 0.9 * F.col("members")))
    fine = materialise((fine if depth < deepest else fine.filter("most < 0")).select("parent"), "fine")
    split = cells.join(fine, "parent").select("region", "id")
    dense = large.join(fine, large["region"] == fine["parent"], "left_anti")
    out = whole(small)
    if fine.head(1):
        out = out.unionByName(join_regions(split, sets, percent, max_region, depth + 1, deepest))
    return out.unionByName(block_links(dense, sets, percent, max_region)) if dense.head(1) else out


def jaccard_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", *, shingle: int = 5, percent: int = 80, max_frequent: int = 200_000, max_region: int = 2_000) -> DataFrame:
    """``doc_id, n_shingles, component_id`` of every document."""
    source = docs.select(F.col(id_col).cast("long").alias("id"), utf8(F.col(text_col)).alias("data"))
    frequent = frequent_shingles(source, shingle, max_frequent)
    seen = materialise(show_sets(source, shingle, percent, frequent), "shown")
    members = seen.filter("n > 0").groupBy("a", "b", "n").agg(F.min("id").alias("id"), F.min_by(F.struct("tokens", "sig"), "id").alias("kept"))
    members = materialise(members.select("a", "b", "n", "id", "kept.tokens", "kept.sig"), "members")

    # regions of the pivots, thinned by signatures to what may link at all
    tokens = members.select("id", F.explode("tokens").alias("token"))
    shared = tokens.groupBy("token").agg(F.min("id").alias("pivot"), F.count("*").alias("n")).filter("n > 1").select("token", "pivot")
    visits = materialise(tokens.join(shared, "token").select("pivot", "id").distinct(), "visits")
    hot = _sizes(visits.withColumnRenamed("pivot", "region"), max_region).select(F.col("region").alias("pivot"))
    signed = visits.join(hot, "pivot", "left_anti").join(members.select("id", "n", "sig"), "id").select("pivot", "id", "n", "sig")
    near = stream_groups(signed, "pivot", lambda _, rows: maybe_linked([r[0] for r in rows], [r[1] for r in rows], [r[2] for r in rows], percent), "x long, y long", ["x", "y"])
    near = near.unionByName(visits.join(hot, "pivot").select(F.col("pivot").alias("x"), F.col("id").alias("y")))
    regions = materialise(connected_components(near, "x", "y").select(F.col("component").alias("region"), F.col("node").alias("id")), "regions")

    sets = materialise(full_sets(only_ids(source, regions.select("id")), shingle), "sets").dropDuplicates(["id"])
    final = connected_components(join_regions(regions, sets, percent, max_region), "x", "y")

    by_set = members.select("a", "b", "n", F.col("id").alias("first_id")).join(final, F.col("first_id") == F.col("node"), "left").select("a", "b", "n", F.coalesce("component", "first_id").alias("component_id"))
    out = seen.select(F.col("id").alias("doc_id"), "n", "a", "b").join(by_set, ["a", "b", "n"], "left")
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"))


def op8_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return settle(lambda: jaccard_components(table(spark, sf_dir, "documents")), "components")


ORACLE = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS words FROM documents
), s AS (
  SELECT doc_id, CASE WHEN len(words) >= 5 THEN list_distinct(list_transform(range(1, len(words) - 3), lambda i: array_to_string(words[i:i + 4], ' ')))
                      WHEN len(words) > 0 THEN [array_to_string(words, ' ')] ELSE [] END AS shingles FROM w
), one AS (
  SELECT doc_id, len(shingles) AS n, unnest(shingles) AS shingle FROM s
), links AS (
  SELECT a.doc_id AS x, b.doc_id AS y FROM one a JOIN one b ON a.shingle = b.shingle AND a.doc_id < b.doc_id
  GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 80 * (a.n + b.n - count(*))
), both_ways AS (
  SELECT x, y FROM links UNION ALL SELECT y, x FROM links
), reached AS (
  SELECT doc_id AS x, doc_id AS root FROM documents
  UNION
  SELECT e.y, r.root FROM reached r JOIN both_ways e ON r.x = e.x
), least AS (
  SELECT x AS doc_id, min(root) AS component_id FROM reached GROUP BY x
)
SELECT s.doc_id, len(s.shingles)::BIGINT AS n_shingles, component_id FROM s JOIN least ON s.doc_id = least.doc_id
"""
