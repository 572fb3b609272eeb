"""Near-duplicate documents: bottom-k sketches of one hash, inverted lists, exact confirmation.

Plan (n documents, k retained values each):

1. One pass over the texts keeps, per document, the size of its shingle set, a 128-bit digest of
   the set and its k smallest hash values. Documents with equal sets become one class.
2. The retained values of the classes form inverted lists. First each list compares its members with one
   hub, chosen by a hash of member *and* value, at a cost of k rows a class. The bottom-k of the union of
   both sketches estimates the similarity, and each class is confirmed on the full sets with its best
   estimated partner. That joins most classes of a group.
3. Then every pair of classes that share a list and are still in different components is compared.
   A class is entered only in its rarest lists: two classes that can be similar share ``least`` of
   their retained values, so they meet in one of the lists left when the ``least - 1`` most frequent
   ones are struck out. Lists with one component are done. Others are compared inside tasks, a
   pair of blocks of at most ``BLOCK`` members at a time, on wider sketches (the whole set, if it has at most
   ``WIDE`` values); only pairs that pass the estimate become rows, and are confirmed on the full sets.

Step 3 leaves no partner out, whatever the size of a list; its comparisons grow with the square of a
list's members that are unresolved, in blocks spread over tasks, and its rows with the links it finds.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.components import components
from ..plans.durable import cut, release
from ..plans.workers import tidy
from .textblocks import blocks, mix, sequence_hash, words

SHINGLE = 5
PERCENT = 75
RETAINED = 24
WIDE = 256
BLOCK = 2048
#: Standard deviations below the asked similarity at which an estimate rejects.
DEVIATIONS = 5.0
_SALT = np.uint64(0xA0761D6478BD642F)


def _sets(column: pa.Array, shingle: int) -> Iterator[np.ndarray]:
    """Sorted distinct 63-bit shingle hashes of each row."""
    for _, _, data, offsets in blocks(column):
        w = words(data, offsets, lower=True)
        hashes, inside = w.shingles(shingle)
        for i in range(len(offsets) - 1):
            a, b = w.row_at[i], w.row_at[i + 1]
            if b - a >= shingle:
                s = np.sort(hashes[a : b - shingle + 1] >> np.uint64(1))
                yield s[np.concatenate(([True], s[1:] != s[:-1]))] if len(s) > 1 else s
            elif b > a:
                yield np.array([sequence_hash(w.hash[a:b]) >> 1], np.uint64)
            else:
                yield np.zeros(0, np.uint64)


def sketches(docs: DataFrame, id_col: str, text_col: str, shingle: int, retained: int) -> DataFrame:
    """(doc_id, n_shingles, set_lo, set_hi, sketch): one row for each row of ``docs``."""

    def run(batches):
        for batch in batches:
            n, lo, hi, kept = [], [], [], []
            for s in _sets(batch.column(1), shingle):
                n.append(len(s))
                lo.append(np.sum(mix(s)).astype(np.int64) if len(s) else 0)
                hi.append(np.sum(mix(s ^ _SALT)).astype(np.int64) if len(s) else 0)
                kept.append(s[:retained].astype(np.int64))
            ends = np.cumsum([0, *map(len, kept)]).astype(np.int32)
            flat = np.concatenate(kept) if kept else np.zeros(0, np.int64)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(n, pa.int64()), pa.array(lo, pa.int64()), pa.array(hi, pa.int64()), pa.ListArray.from_arrays(pa.array(ends), pa.array(flat))],
                names=["doc_id", "n_shingles", "set_lo", "set_hi", "sketch"],
            )

    picked = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return picked.mapInArrow(tidy(run), "doc_id long, n_shingles long, set_lo long, set_hi long, sketch array<long>")


def _sets_of(docs: DataFrame, ends: DataFrame, id_col: str, text_col: str, shingle: int) -> DataFrame:
    """(doc_id, members): full shingle sets of the documents ``ends``. The texts travel compressed."""

    def pack(batches):
        for batch in batches:
            small = [zlib.compress((t or "").encode(), 1) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(small, pa.binary())], names=["doc_id", "packed"])

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                texts = pa.array([zlib.decompress(x).decode() for x in part.column(1).to_pylist()], pa.string())
                kept = [s.astype(np.int64) for s in _sets(texts, shingle)]
                ends_ = np.cumsum([0, *map(len, kept)]).astype(np.int32)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.ListArray.from_arrays(pa.array(ends_), pa.array(np.concatenate(kept)))], names=["doc_id", "members"])

    picked = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).where("doc_id is not null")
    asked = picked.mapInArrow(tidy(pack), "doc_id long, packed binary").join(ends, "doc_id", "left_semi")
    return asked.mapInArrow(tidy(run), "doc_id long, members array<long>").groupBy("doc_id").agg(F.max("members").alias("members"))


def _labelled(classes: DataFrame, label: DataFrame | None) -> DataFrame:
    """Classes with their component so far."""
    if label is None:
        return classes.withColumn("comp", F.col("rep"))
    return classes.join(label.select(F.col("vertex").alias("rep"), F.col("component").alias("comp")), "rep", "left").withColumn("comp", F.coalesce("comp", "rep"))


def _hub_pairs(classes: DataFrame, percent: int) -> DataFrame:
    """(x, y): classes that meet the hub of a list, sizes compatible.

    The hub of a list is a minimum, combined on the map side."""
    lists = classes.select("rep", "n", F.explode("sketch").alias("value"))
    hubs = lists.groupBy("value").agg(F.count("*").alias("members"), F.min(F.struct(F.xxhash64("rep", "value").alias("o"), "rep", "n")).alias("h")).where("members > 1")
    met = lists.join(hubs.select("value", F.col("h.rep").alias("other"), F.col("h.n").alias("other_n")), "value")
    met = met.where((F.col("rep") != F.col("other")) & (F.lit(100) * F.least("n", "other_n") >= F.lit(percent) * F.greatest("n", "other_n")))
    return met.select(F.least("rep", "other").alias("x"), F.greatest("rep", "other").alias("y")).distinct()


def _wide_of(docs: DataFrame, ends: DataFrame, id_col: str, text_col: str, shingle: int) -> DataFrame:
    """(rep, wide): the upper 32 bits of the ``WIDE`` smallest shingle hashes of the documents ``ends``."""

    def run(batches):
        for batch in batches:
            kept = [((s[:WIDE] >> np.uint64(31)).astype(np.int64) - (1 << 31)).astype(np.int32) for s in _sets(batch.column(1), shingle)]
            at = np.cumsum([0, *map(len, kept)]).astype(np.int32)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array(at), pa.array(np.concatenate(kept) if kept else np.zeros(0, np.int32)))], names=["rep", "wide"])

    picked = docs.select(F.col(id_col).cast("long").alias("rep"), F.col(text_col).alias("text")).where("rep is not null")
    return picked.mapInArrow(tidy(run), "rep long, wide array<int>").join(ends, "rep", "left_semi").groupBy("rep").agg(F.max("wide").alias("wide"))


def _least_estimate(p: float, k, union):
    """Least share of ``k`` values drawn without replacement from a union of ``union`` that a similarity ``p`` shows."""
    left = np.maximum(union - k, 0) / np.maximum(union - 1, 1)
    return p - DEVIATIONS * np.sqrt(p * (1 - p) / np.maximum(k, 1) * left) - 1e-3


_PAD = np.iinfo(np.int64).max


def similar_rows(wide: np.ndarray, n: np.ndarray, i: np.ndarray, j: np.ndarray, p: float) -> np.ndarray:
    """Which pairs of rows of padded sketches can have similarity ``p``, by the sketch of their union."""
    passed = np.zeros(len(i), bool)
    last = np.where(n > WIDE, wide[:, -1], _PAD - 1)
    for at in range(0, len(i), 4096):
        a, b = i[at : at + 4096], j[at : at + 4096]
        both = np.sort(np.concatenate((wide[a], wide[b]), 1), 1)
        seen = both <= np.minimum(last[a], last[b])[:, None]
        common = ((both[:, 1:] == both[:, :-1]) & seen[:, 1:]).sum(1)
        size = np.maximum(seen.sum(1) - common, 1)
        passed[at : at + 4096] = common / size >= _least_estimate(p, size, np.maximum((n[a] + n[b]) / (1 + p), size))
    return passed


def first_meeting(keys: np.ndarray, value: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Which pairs of rows share no entered list with a value below ``value``: a pair counts in one list only."""
    first = np.zeros(len(i), bool)
    for at in range(0, len(i), 4096):
        a, b = keys[i[at : at + 4096]], keys[j[at : at + 4096]]
        met = ((a[:, :, None] == b[:, None, :]) & (a < value)[:, :, None]).any((1, 2))
        first[at : at + 4096] = ~met
    return first


def block_pairs(wide: np.ndarray, n: np.ndarray, comp: np.ndarray, left: np.ndarray, right: np.ndarray, p: float, keys: np.ndarray, value: int) -> tuple[np.ndarray, np.ndarray]:
    """Pairs (row of ``left``, row of ``right``) in different components that can have similarity ``p``.

    Values that many members have are counted by a matrix product, the others are bounded by their number."""
    values, place, counts = np.unique(wide, return_inverse=True, return_counts=True)
    place, real = place.reshape(wide.shape), values != _PAD
    often = real & (counts >= max(8, len(n) / 16))
    column = np.cumsum(often) - 1
    table = np.zeros((len(n), int(often.sum())), np.float32)
    at, slot = np.nonzero(often[place])
    table[at, column[place[at, slot]]] = 1
    rest = (real & ~often & (counts > 1))[place].sum(1)
    out = []
    for begin in range(0, len(left), 256):
        a = left[begin : begin + 256, None]
        most = table[a[:, 0]] @ table[right].T + np.minimum(rest[a], rest[right])
        total, whole = n[a] + n[right], np.maximum(n[a], n[right]) <= WIDE
        need = np.where(whole, (p - 1e-3) / (1 + p) * total, _least_estimate(p, WIDE, np.maximum(total / (1 + p), WIDE)) * WIDE)
        fits = (most >= need) & (comp[a] != comp[right]) & (np.minimum(n[a], n[right]) >= p * np.maximum(n[a], n[right]) - 1e-9)
        x, y = np.nonzero(fits)
        x, y = left[begin + x], right[y]
        here = first_meeting(keys, value, x, y)
        x, y = x[here], y[here]
        ok = similar_rows(wide, n, x, y, p)
        out.append((x[ok], y[ok]))
    return np.concatenate([o[0] for o in out]), np.concatenate([o[1] for o in out])


def _compared(percent: int, retained: int):
    """Pairs of each group (value, bi, bj) of a partition sorted by it; a group may run over batches."""
    p = percent / 100

    def padded(column: pa.ChunkedArray, width: int) -> np.ndarray:
        lists = column.combine_chunks()
        lists = lists.chunk(0) if isinstance(lists, pa.ChunkedArray) else lists
        ends = lists.offsets.to_numpy()
        out = np.full((len(lists), width), _PAD)
        out[np.arange(width) < np.diff(ends)[:, None]] = np.asarray(lists.values)[ends[0] : ends[-1]].astype(np.int64)
        return out

    def pairs(group: pa.Table) -> pa.RecordBatch:
        n, comp, rep, part = (group.column(c).to_numpy() for c in ("n", "comp", "rep", "part"))
        wide, keys, value = padded(group.column("wide"), WIDE), padded(group.column("keys"), retained), group.column("value")[0].as_py()
        if group.column("bi")[0].as_py() != group.column("bj")[0].as_py():
            mine = part == group.column("bi")[0].as_py()
            i, j = block_pairs(wide, n, comp, np.nonzero(mine)[0], np.nonzero(~mine)[0], p, keys, value)
        elif len(n) > 32:
            i, j = block_pairs(wide, n, comp, np.arange(len(n)), np.arange(len(n)), p, keys, value)
        else:
            i, j = np.triu_indices(len(n), 1)
            fits = (comp[i] != comp[j]) & (100 * np.minimum(n[i], n[j]) >= percent * np.maximum(n[i], n[j]))
            i, j = i[fits], j[fits]
            here = first_meeting(keys, value, i, j)
            i, j = i[here], j[here]
            ok = similar_rows(wide, n, i, j, p)
            i, j = i[ok], j[ok]
        found = np.unique(np.stack((np.minimum(rep[i], rep[j]), np.maximum(rep[i], rep[j])), 1), axis=0)
        return pa.RecordBatch.from_arrays([pa.array(found[:, 0], pa.int64()), pa.array(found[:, 1], pa.int64())], names=["x", "y"])

    def run(batches):
        waiting = None
        for batch in batches:
            table = pa.Table.from_batches([batch])
            waiting = table if waiting is None else pa.concat_tables([waiting, table])
            keys = np.stack([waiting.column(c).to_numpy() for c in ("value", "bi", "bj")], 1)
            starts = np.concatenate(([0], np.nonzero((keys[1:] != keys[:-1]).any(1))[0] + 1))
            for a, b in zip(starts[:-1], starts[1:], strict=True):
                yield pairs(waiting.slice(a, b - a))
            waiting = waiting.slice(starts[-1])
        if waiting is not None and waiting.num_rows:
            yield pairs(waiting)

    return run


def _remaining_pairs(docs: DataFrame, classes: DataFrame, id_col: str, text_col: str, shingle: int, percent: int, retained: int) -> DataFrame:
    """(x, y): all pairs in different components that share lists enough and pass the estimate on wide sketches."""
    p = percent / 100
    least = max(p - DEVIATIONS * math.sqrt(p * (1 - p) / retained), 0.0)
    lists = classes.select("rep", "n", "comp", F.size("sketch").alias("m"), F.explode("sketch").alias("value"))
    counts = lists.groupBy("value").agg(F.count("*").alias("members"), F.min("comp").alias("c1"), F.max("comp").alias("c2")).where("members > 1")
    shared = lists.join(counts.select("value", "members", (F.col("c1") < F.col("c2")).alias("open")), "value")
    mine = shared.groupBy("rep", "n", "comp", "m").agg(F.array_sort(F.collect_list(F.struct("members", "value", "open"))).alias("lists"))
    length = F.size("lists") - F.greatest(F.ceil(F.lit(least) * F.col("m")), F.lit(1)) + 1
    rarest = mine.withColumn("lists", F.slice("lists", 1, F.greatest(length, F.lit(0)).cast("int")))
    opened = cut(rarest.select("rep", "n", "comp", F.expr("transform(filter(lists, l -> l.open), l -> l.value)").alias("keys")).where(F.size("keys") > 0))
    entered = opened.select("rep", "n", "comp", F.explode("keys").alias("value"))
    sizes = entered.groupBy("value").agg(F.count("*").alias("members"), F.min("comp").alias("c1"), F.max("comp").alias("c2")).where("c1 < c2")
    entered = cut(entered.join(sizes.select("value", F.ceil(F.col("members") / BLOCK).cast("int").alias("parts")), "value"))
    wide = cut(_wide_of(docs, entered.select("rep").distinct(), id_col, text_col, shingle))
    copies = entered.withColumn("part", F.pmod(F.xxhash64("rep"), "parts").cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    copies = copies.select("value", F.least("part", "other").alias("bi"), F.greatest("part", "other").alias("bj"), "part", "rep", "n", "comp")
    rows = copies.join(wide.join(opened.select("rep", "keys"), "rep"), "rep").select("value", "bi", "bj", "part", "rep", "n", "comp", "wide", "keys")
    dealt = rows.repartition("value", "bi", "bj").sortWithinPartitions("value", "bi", "bj")
    return dealt.mapInArrow(tidy(_compared(percent, retained)), "x long, y long")


def _estimated(pairs: DataFrame, classes: DataFrame, retained: int, percent: int) -> DataFrame:
    """Pairs whose union sketch allows the similarity, with the estimate."""
    side = lambda c, s: classes.select(F.col("rep").alias(c), F.col("sketch").alias(s))
    both = pairs.join(side("x", "sx"), "x").join(side("y", "sy"), "y")
    union = F.slice(F.array_sort(F.array_union("sx", "sy")), 1, retained)
    est = F.size(F.array_intersect(F.array_intersect("sx", "sy"), union)) / F.size(union)
    p = percent / 100
    least = p - DEVIATIONS * math.sqrt(p * (1 - p) / retained)
    return both.select("x", "y", est.alias("est")).where(F.col("est") >= least)


def _confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    side = lambda c, s: sets.select(F.col("doc_id").alias(c), F.col("members").alias(s))
    both = pairs.select("x", "y").join(side("x", "mx"), "x").join(side("y", "my"), "y")
    common = F.size(F.array_intersect("mx", "my"))
    sized = both.select("x", "y", common.alias("common"), (F.size("mx") + F.size("my")).alias("total"))
    return sized.where(F.lit(100) * F.col("common") >= F.lit(percent) * (F.col("total") - F.col("common"))).select("x", "y")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE, percent: int = PERCENT, retained: int = RETAINED) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_shingles, component_id, kept.

    Two documents are linked when 100*|A∩B| >= percent*|A∪B| for their sets of distinct
    ``shingle``-word shingles (A-Z lower-cased; with fewer words the whole sequence). component_id is
    the smallest id reachable over links, kept tells whether that is the document itself. A null or
    wordless text has no set, links with nothing and is kept. A row with a null id cannot be named
    as partner: its component is null and it is kept. Rows that repeat an id share its component.
    Other columns of ``docs`` are ignored; an empty table gives an empty result.
    """
    found = cut(sketches(docs, id_col, text_col, shingle, retained))
    key = ["n_shingles", "set_lo", "set_hi"]
    known = found.where("doc_id is not null and n_shingles > 0")
    classes = cut(known.groupBy(*key).agg(F.min("doc_id").alias("rep"), F.first("sketch").alias("sketch")).withColumn("n", F.col("n_shingles")))
    links, sets, label = None, None, None
    for step in ("hubs", "rest"):
        if step == "hubs":  # the best estimated partner of either side
            met = cut(_estimated(_hub_pairs(classes, percent), classes, retained, percent))
            best = lambda own, other: met.groupBy(F.col(own).alias("doc")).agg(F.max(F.struct("est", F.col(other).alias("mate"))).alias("b")).select(F.least("doc", "b.mate").alias("x"), F.greatest("doc", "b.mate").alias("y"))  # noqa: B023, E731
            pairs = cut(best("x", "y").unionByName(best("y", "x")).distinct())
        else:
            pairs = cut(_remaining_pairs(docs, _labelled(classes, label), id_col, text_col, shingle, percent, retained))
        if pairs.isEmpty():
            continue
        release(docs.sparkSession)
        ends = pairs.select(F.col("x").alias("doc_id")).union(pairs.select("y")).distinct()
        if sets is not None:
            ends = ends.join(sets.select("doc_id"), "doc_id", "left_anti")
        more = cut(_sets_of(docs, ends, id_col, text_col, shingle))
        sets = more if sets is None else sets.unionByName(more)
        release(docs.sparkSession)
        new = cut(_confirmed(pairs, sets, percent))
        links = new if links is None else links.unionByName(new)
        label = cut(components(links, "x", "y"))
        release(docs.sparkSession)
    mapped = classes.select(*key, "rep")
    if links is not None:
        mapped = mapped.join(label.select(F.col("vertex").alias("rep"), "component"), "rep", "left").select(*key, F.coalesce("component", "rep").alias("rep"))
    out = found.select("doc_id", *key).join(mapped, key, "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("rep", "doc_id"))
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(component == F.col("doc_id"), F.lit(True)).alias("kept"))
