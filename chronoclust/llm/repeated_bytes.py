"""Repeated strings of ``width`` bytes over a collection, found by sparse suffix sorting.

Sorting every suffix of the collection is not needed: each ``width``-byte string is represented by one of
its own ``gram``-byte substrings, the one with the smallest hash (winnowing), so equal strings are
represented by equal substrings at equal depth. Only suffixes at represented places are sorted, and
only where the same substring stands at two places at least.

1. Winnowed grams (hash, document, position) with a digest of their surroundings, the bytes that a
   string through the place can have. Places with equal surroundings are combined in each batch
   before the exchange; all but the earliest are repeats at once. Grams that stand in one
   surrounding only are dropped. Equal grams and equal surroundings are told by two 64-bit hashes together, not
   byte by byte: the one step whose result rests on hashes.
2. One join with the texts (sent compressed) cuts the surroundings of the remaining first places: at
   most ``width - gram`` bytes before and ``width`` bytes from it on.
3. Groups of one gram are sorted on both sides of it, deep-shallow: multikey quicksort of 8-byte words to
   a shallow depth, then blind tries order what is still tied. Common prefixes of neighbours give, for
   each depth d, classes of equal strings that begin d bytes before the gram. All but the earliest of
   a class are repeats.
4. Repeats become byte ranges of their document; one more join with the texts cuts them out.

A group of one gram is worked on twice, for strings that reach further to the left and further to the right, and
is dealt out by half of that side too, so a frequent gram with different surroundings is spread.
"""

from __future__ import annotations

import hashlib
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.durable import Tables
from .textblocks import blocks, mix, powers
from .winnow import byte_grams, picked

WIDTH = 100
GRAM = 32
SHALLOW = 32
#: Places that are combined before the exchange at a time.
COMBINE = 150_000


# --- deep-shallow sorting -------------------------------------------------------------------------


class BlindTrie:
    """Orders byte strings of one length by inserting them into a trie that stores only the depths of
    branching; a search compares one byte a branch and is verified once against the leaf it finds."""

    def __init__(self, strings: list[bytes]):
        self.strings, self.root = strings, None

    def add(self, i: int) -> None:
        s = self.strings[i]
        if self.root is None:
            self.root = [i]
            return
        node, way = self.root, []
        while isinstance(node, tuple):
            way.append(node)
            node = node[1].get(s[node[0]]) or next(iter(node[1].values()))
        other = self.strings[node[0]]
        if s == other:
            node.append(i)
            return
        depth = next(d for d, (a, b) in enumerate(zip(s, other, strict=True)) if a != b)
        above, below = None, self.root
        for step in way:
            if step[0] >= depth:
                break
            above, below = step, step[1].get(s[step[0]])
            if below is None:
                break
        if below is None:
            above[1][s[above[0]]] = [i]
        elif isinstance(below, tuple) and below[0] == depth:
            below[1][s[depth]] = [i]
        else:
            fork = (depth, {other[depth]: below, s[depth]: [i]})
            if above is None:
                self.root = fork
            else:
                above[1][s[above[0]]] = fork

    def order(self) -> list[int]:
        out, todo = [], [self.root] if self.root is not None else []
        while todo:
            node = todo.pop()
            if isinstance(node, tuple):
                todo += [node[1][b] for b in sorted(node[1], reverse=True)]
            else:
                out += node
        return out


def multikey(group: np.ndarray, keys: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Multikey quicksort of rows of words within ascending ``group``, to ``depth`` words: the order, and a number for
    each place that tells rows tied so far. All open segments are split at once: around the word of
    their middle row into less, equal and greater; only the equal part goes on to the next word."""
    n = len(group)
    order = np.argsort(group, kind="stable")
    segment = np.concatenate(([0], np.cumsum(group[order][1:] != group[order][:-1])))
    level = np.zeros(n, np.int64)
    while True:
        at = np.flatnonzero((np.bincount(segment)[segment] > 1) & (level < depth))
        if not len(at):
            return order, segment
        rows, s = order[at], segment[at]
        value = keys[rows, level[at]]
        first = np.flatnonzero(np.concatenate(([True], s[1:] != s[:-1])))
        count = np.diff(np.append(first, len(s)))
        pivot = np.repeat(value[first + count // 2], count)
        part = 3 * s + np.where(value < pivot, 0, np.where(value == pivot, 1, 2))
        by = np.argsort(part, kind="stable")
        order[at] = rows[by]
        level[at] += part[by] % 3 == 1
        name = 3 * segment + 1
        name[at] = part[by]
        segment = np.concatenate(([0], np.cumsum(name[1:] != name[:-1])))


def deep_shallow(group: np.ndarray, text: np.ndarray, shallow: int = SHALLOW) -> np.ndarray:
    """Order of the rows of ``text`` (n, length) within ascending ``group``."""
    n, length = text.shape
    width = -(-length // 8) * 8
    padded = np.zeros((n, width), np.uint8)
    padded[:, :length] = text
    keys = padded.view(">u8").astype(np.uint64)
    depth = min(-(-shallow // 8), keys.shape[1])
    order, tied_with = multikey(group, keys, depth)
    if depth == keys.shape[1]:
        return order
    same = tied_with[1:] == tied_with[:-1]
    starts = np.flatnonzero(np.concatenate(([True], ~same)))
    ends = np.concatenate((starts[1:], [n]))
    rest = keys[:, depth:]
    equal = np.zeros(n, bool)
    equal[1:] = same & (rest[order][1:] == rest[order][:-1]).all(1)
    settled = np.add.reduceat(equal.astype(np.int64), starts) == ends - starts - 1
    for a, b in zip(starts[(ends - starts > 1) & ~settled], ends[(ends - starts > 1) & ~settled], strict=True):
        tied = order[a:b]
        trie = BlindTrie([text[i, 8 * depth :].tobytes() for i in tied])
        for i in range(b - a):
            trie.add(i)
        order[a:b] = tied[trie.order()]
    return order


def common_prefixes(order: np.ndarray, group: np.ndarray, text: np.ndarray) -> np.ndarray:
    """Length of the common prefix of each row with the one before it in ``order``; -1 over a group's border."""
    out = np.full(len(order), -1, np.int64)
    if len(order) > 1:
        unequal = text[order[1:]] != text[order[:-1]]
        length = np.where(unequal.any(1), unequal.argmax(1), text.shape[1])
        out[1:] = np.where(group[order[1:]] == group[order[:-1]], length, -1)
    return out


def repeated_depths(group: np.ndarray, left: np.ndarray, right: np.ndarray, room_left: np.ndarray, room_right: np.ndarray, rank: np.ndarray, depths: range, width: int) -> tuple[np.ndarray, np.ndarray]:
    """For each row the least and the greatest depth d at which the string from d bytes before the gram
    on also begins at a row of its group with a smaller ``rank``; (0, -1) where there is none.

    ``left`` holds the bytes before the gram in reverse, ``right`` those from the gram on."""
    n = len(group)
    lows, highs = np.zeros(n, np.int64), np.full(n, -1, np.int64)
    if n < 2:
        return lows, highs
    order_r, order_l = deep_shallow(group, right), deep_shallow(group, left)
    lcp_r, lcp_l = common_prefixes(order_r, group, right), common_prefixes(order_l, group, left)
    reach = np.minimum(room_left, depths[-1])
    for d in depths:
        valid = (reach >= d) & (room_right >= width - d)
        if valid.sum() < 2:
            continue
        class_r, class_l = np.empty(n, np.int64), np.empty(n, np.int64)
        class_r[order_r] = np.cumsum(lcp_r < width - d)
        class_l[order_l] = np.cumsum(lcp_l < d)
        rows = np.flatnonzero(valid)
        key = class_r[rows] * (n + 1) + class_l[rows]
        by = np.lexsort((rank[rows], key))
        later = np.concatenate(([False], key[by][1:] == key[by][:-1]))
        hit = rows[by[later]]
        lows[hit] = np.where(highs[hit] < 0, d, lows[hit])
        highs[hit] = d
    return lows, highs


# --- Spark stages ------------------------------------------------------------------------------------


def _anchors(docs: DataFrame, width: int, gram: int) -> DataFrame:
    """(gram, around, doc_id, at, room_left, room_right, known) of the represented places.

    ``around`` digests all bytes that a string through the place can have. Of places with equal
    surroundings among ``COMBINE`` at a time only the first goes on under its gram; the others are known to be
    repeats (``known``) and are dealt out by document, so copies are combined before the exchange."""
    before = width - gram

    def combined(parts):
        columns = [np.concatenate(c) for c in zip(*parts, strict=True)]
        order = np.lexsort((columns[3], columns[2], columns[1], columns[0]))
        columns = [c[order] for c in columns]
        known = np.zeros(len(order), bool)
        known[1:] = (columns[0][1:] == columns[0][:-1]) & (columns[1][1:] == columns[1][:-1])
        columns[0] = np.where(known, mix(columns[2].astype(np.uint64)).astype(np.int64), columns[0])
        return pa.RecordBatch.from_arrays([*map(pa.array, columns), pa.array(known)], names=["gram", "around", "doc_id", "at", "room_left", "room_right", "known"])

    def run(batches):
        for batch in batches:
            ids, base, parts = batch.column(0).to_numpy(zero_copy_only=False), batch.column(2).to_numpy(zero_copy_only=False) << 32, []
            for first, _, data, offsets in blocks(batch.column(1)):
                hashes, inside, sums, down = byte_grams(data, offsets, gram)
                at = picked(hashes, inside, np.minimum(offsets, len(hashes)), before + 1)
                row = np.searchsorted(offsets, at, "right") - 1
                long = (np.diff(offsets) >= width)[row]
                at, row = at[long], row[long]
                left, right = np.minimum(at - offsets[row], before), np.minimum(offsets[row + 1] - at, width)
                around = mix((sums[at + right] - sums[at - left]) * down[at - left] + (left * 1024 + right).astype(np.uint64))
                parts.append((hashes[at].astype(np.int64), around.astype(np.int64), ids[first + row].astype(np.int64), (at - offsets[row]) + base[first + row], left.astype(np.int32), right.astype(np.int32)))
                if sum(len(x[0]) for x in parts) > COMBINE:
                    yield combined(parts)
                    parts = []
            if parts:
                yield combined(parts)

    return docs.mapInArrow(run, "gram long, around long, doc_id long, at long, room_left int, room_right int, known boolean")


def _settled(anchors: DataFrame) -> DataFrame:
    """The same rows, without those whose gram stands in one surrounding only; ``known`` is now true
    for every place whose surroundings stand at an earlier place too.

    Rows of a gram arrive sorted and are passed on as they stream by; only the first one is held."""

    def run(batches):
        last, held, template = None, None, None
        for batch in batches:
            template = batch
            known = batch.column(6).to_numpy(zero_copy_only=False)
            rows = np.flatnonzero(~known)
            out = [batch.filter(pa.array(known))]
            if len(rows):
                g, k = batch.column(0).to_numpy()[rows], batch.column(1).to_numpy()[rows]
                same_g, same_k = np.empty(len(rows), bool), np.empty(len(rows), bool)
                same_g[1:], same_k[1:] = g[1:] == g[:-1], k[1:] == k[:-1]
                same_g[0], same_k[0] = last is not None and g[0] == last[0], last is not None and k[0] == last[1]
                later = same_g & same_k
                run_of = np.cumsum(~same_g)  # 0: the gram that the previous batch ended with
                several = np.bincount(run_of[~later], minlength=run_of[-1] + 1)
                emit = ~later & (several[run_of] > 1)
                emit |= ~later & (run_of == 0)
                if held is not None and several[0]:
                    out.append(held)
                    held = None
                if run_of[-1] > 0:
                    end = np.flatnonzero((run_of == run_of[-1]) & ~later)
                    held = batch.slice(int(rows[end[0]]), 1) if len(end) == 1 else None
                last = (g[-1], k[-1])
                out.append(batch.take(pa.array(rows[emit])))
                repeats = batch.take(pa.array(rows[later]))
                out.append(pa.RecordBatch.from_arrays([*repeats.columns[:6], pa.array(np.ones(repeats.num_rows, bool))], schema=batch.schema))
            yield from (b for b in out if b.num_rows)
        if template is not None:
            yield template.slice(0, 0)

    dealt = anchors.repartition("gram").sortWithinPartitions("gram", "around", "doc_id", "at")
    return dealt.mapInArrow(run, anchors.schema)


def _compressed(docs: DataFrame) -> DataFrame:
    def run(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([zlib.compress((t or "").encode(), 1) for t in batch.column(1).to_pylist()], pa.binary()), batch.column(2)], names=["doc_id", "packed", "part"])

    return docs.mapInArrow(run, "doc_id long, packed binary, part long")


def _surroundings(placed: DataFrame, width: int, gram: int) -> DataFrame:
    """Each asked place twice, once for either side: (gram, half, side, doc_id, at, room_left, room_right, around).

    Side 0 serves strings that begin at most ``half`` bytes before the gram, side 1 the others; each
    carries only the bytes that its strings can have, and is dealt out by the bytes that all of them have."""
    before, half = width - gram, (width - gram) // 2

    def run(batches):
        for batch in batches:
            for doc, packed, grams, places in zip(*[c.to_pylist() for c in batch.columns], strict=True):
                raw = zlib.decompress(packed)
                padded = np.frombuffer(bytes(before) + raw + bytes(width), np.uint8)
                at, grams = np.array(places, np.int64), np.array(grams, np.int64)
                base, at = at >> 32 << 32, at & 0xFFFFFFFF
                around = padded[at[:, None] + np.arange(before + width)]
                left, right = np.minimum(at, before), np.minimum(len(raw) - at, width)
                for side, fits, lo, hi, a, b in ((0, right >= width - half, before - half, before + width, before + gram, before + width - half), (1, left > half, 0, before + width - half - 1, before - half - 1, before)):
                    part = np.ascontiguousarray(around[fits])
                    same = np.ascontiguousarray(part[:, a:b]).astype(np.uint64) + np.uint64(1)
                    key = mix((same * powers(b - a)[: b - a]).sum(1, dtype=np.uint64) + np.uint64(side)).astype(np.int64)
                    text = np.ascontiguousarray(part[:, lo:hi])
                    n, size = text.shape
                    binary = pa.FixedSizeBinaryArray.from_buffers(pa.binary(size), n, [None, pa.py_buffer(text.tobytes())]).cast(pa.binary())
                    yield pa.RecordBatch.from_arrays([pa.array(grams[fits]), pa.array(key), pa.array(np.full(n, side, np.int32)), pa.array(np.full(n, doc, np.int64)), pa.array((at + base)[fits]), pa.array(left[fits].astype(np.int32)), pa.array(right[fits].astype(np.int32)), binary], names=["gram", "half", "side", "doc_id", "at", "room_left", "room_right", "around"])

    def joined(batches):
        held, rows = [], 0
        for b in run(batches):
            held.append(b)
            rows += b.num_rows
            if rows > 8192:
                yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]
                held, rows = [], 0
        if rows:
            yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]

    return placed.mapInArrow(joined, "gram long, half long, side int, doc_id long, at long, room_left int, room_right int, around binary")


def _repeats(sides: DataFrame, width: int, gram: int) -> DataFrame:
    """(doc_id, start, end): ranges covered by strings that begin earlier, for the first place of each surrounding
    (twice, as :func:`_surroundings` gives it)."""
    before, half = width - gram, (width - gram) // 2

    def run(batches):
        held, size = [], 0

        def solve(table: pa.Table):
            pairs = []
            side = table.column("side").to_numpy()
            a, b = table.column("gram").to_numpy(), table.column("half").to_numpy()
            group = np.concatenate(([0], np.cumsum((a[1:] != a[:-1]) | (b[1:] != b[:-1]) | (side[1:] != side[:-1]))))
            many = np.bincount(group)[group] > 1
            if not many.any():
                return None
            doc, at, room_l, room_r = (table.column(c).to_numpy()[many].astype(np.int64) for c in ("doc_id", "at", "room_left", "room_right"))
            group, side, around = group[many], side[many], table.column("around").filter(pa.array(many))
            for s, depths in ((0, range(half + 1)), (1, range(half + 1, before + 1))):
                mine = np.flatnonzero(side == s)
                if len(mine) < 2:
                    continue
                rank = np.empty(len(mine), np.int64)
                rank[np.lexsort((at[mine], doc[mine]))] = np.arange(len(mine))
                # side 0 holds ``half`` bytes before the gram, side 1 all ``before``; what is missing is never compared
                ahead = half if s == 0 else before
                text = np.frombuffer(b"".join(around.take(pa.array(mine)).to_pylist()), np.uint8).reshape(len(mine), -1)
                low, high = repeated_depths(group[mine], text[:, :ahead][:, ::-1], text[:, ahead:], room_l[mine], room_r[mine], rank, depths, width)
                hit = np.flatnonzero(high >= 0)
                pairs.append((doc[mine][hit], at[mine][hit] - high[hit], at[mine][hit] - low[hit] + width))
            if not pairs:
                return None
            return pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*pairs, strict=True)], names=["doc_id", "start", "end"])

        for batch in batches:
            held.append(batch)
            size += batch.num_rows
            if size < 20_000:
                continue
            table = pa.Table.from_batches(held)
            g, h = table.column("gram").to_numpy(), table.column("half").to_numpy()
            differs = np.flatnonzero((g != g[-1]) | (h != h[-1]))
            done = int(differs[-1]) + 1 if len(differs) else 0
            if done and (out := solve(table.slice(0, done))) is not None:
                yield out
            held, size = table.slice(done).to_batches(), table.num_rows - done
        if held and (out := solve(pa.Table.from_batches(held))) is not None:
            yield out

    dealt = sides.repartition("gram", "half").sortWithinPartitions("gram", "half", "side")
    return dealt.mapInArrow(run, "doc_id long, start long, end long")


def _cut_out(marked: DataFrame) -> DataFrame:
    """Counts and digest of each text without its marked ranges."""

    def run(batches):
        for batch in batches:
            rows = []
            for doc, packed, starts, ends in zip(*[c.to_pylist() for c in batch.columns], strict=True):
                raw = zlib.decompress(packed)
                kept, at, gone, spans = hashlib.sha256(), 0, 0, 0
                reach = -1
                for a, b in sorted((a & 0xFFFFFFFF, b & 0xFFFFFFFF) for a, b in zip(starts or (), ends or (), strict=True)):
                    if a > reach:
                        spans += 1
                        kept.update(raw[max(reach, 0) : a])
                        at = a
                    gone += max(0, b - max(at, reach, a))
                    reach = max(reach, b)
                kept.update(raw[max(reach, 0) :])
                rows.append((doc, len(raw), gone, spans, kept.hexdigest()))
            columns = list(zip(*rows, strict=True)) or [[]] * 5
            types = [pa.int64()] * 4 + [pa.string()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    return marked.mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def _parts(texts: DataFrame) -> tuple[DataFrame, DataFrame]:
    """``texts`` with a number ``part`` for the different texts of one id (0 where an id has one text), and the same with
    each (doc_id, part) once and no null ids. Only rows of ids that stand more than once are exchanged for it."""
    counted = texts.select("doc_id", F.xxhash64("text").alias("h")).groupBy("doc_id").agg(F.count("*").alias("rows")).where("rows > 1 and doc_id is not null").select("doc_id")
    first = texts.withColumn("part", F.lit(0).cast("long"))
    if counted.isEmpty():
        return first, first.where("doc_id is not null")
    rank = Window.partitionBy("doc_id").orderBy("text")
    several = texts.join(counted, "doc_id", "left_semi").withColumn("part", (F.dense_rank().over(rank) - 1).cast("long"))
    rest = first.join(counted, "doc_id", "left_anti")
    return rest.unionByName(several), rest.where("doc_id is not null").unionByName(several.dropDuplicates(["doc_id", "part"]))


def without_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, gram: int = GRAM) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_bytes, n_removed, n_spans, kept_sha256.

    Removed is every UTF-8 byte covered by a ``width``-byte string that also starts earlier: in a
    document with a smaller id, or before it in the same one. Overlaps count, strings never cross
    documents and are judged on the input. A null or empty text has nothing to remove. Rows equal in id and text
    are one document and get its result; different texts of one id are documents of their own, the smaller
    text the earlier one. A row with a null id is returned untouched and does not count as an earlier place.
    Other columns are ignored; an empty table gives an empty result.
    """
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    texts, named = _parts(texts)
    places = Tables(docs.sparkSession).put("places", _settled(_anchors(named, width, gram)))
    part = F.shiftright("at", 32).alias("part")
    # Later places of equal surroundings: every string that fits is a repeat.
    later = places.where("known").where(F.col("room_left") + F.col("room_right") >= width).select("doc_id", part, (F.col("at") - F.col("room_left")).alias("start"), (F.col("at") + F.col("room_right")).alias("end"))
    asked = places.where("not known").groupBy("doc_id", part).agg(F.collect_list("gram").alias("grams"), F.collect_list("at").alias("places"))
    placed = _compressed(named).join(asked, ["doc_id", "part"]).select("doc_id", "packed", "grams", "places")
    ranges = _repeats(_surroundings(placed, width, gram), width, gram).select("doc_id", F.shiftright("start", 32).alias("part"), "start", "end")
    marks = ranges.unionByName(later).groupBy("doc_id", "part").agg(F.sort_array(F.collect_set(F.struct("start", "end"))).alias("r")).select("doc_id", "part", F.col("r.start").alias("starts"), F.col("r.end").alias("ends"))
    return _cut_out(_compressed(texts).join(marks, ["doc_id", "part"], "left").select("doc_id", "packed", "starts", "ends"))
