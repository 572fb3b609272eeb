"""Pair counts by tiles of the co-occurrence matrix, without an exchange of pairs.

Keywords of an interval are numbered by rising document frequency (their *place*). A tile is a range of places; its task
gets, of every post with a keyword in that range, the places from there on, and counts all pairs whose first
place lies in the range. The exchange carries keyword lists, a few times the postings, never pairs. Within a task the rows of
a tile are counted in strips of ``CELLS`` cells, with an array of counts where pairs are dense and by sorting where
they are sparse. A least correlation bounds the ratio of two odds, so each place has a last place
that it can be paired with: that part of the matrix is not visited, and nothing that reaches the threshold is lost.

Lists travel as steps between places, 7 bits a byte. A task holds its tile's lists (4 bytes a place) and one strip, so its memory grows with the posts of one interval. Keywords
beyond ``VOCABULARY`` rows meet their postings by exchange; the lists are then stored and the exchange deleted before tiles are dealt.
Where no least correlation thins the pairs out, a tile gets its words beside its lists and names its pairs itself: to join
them with the keywords would exchange every pair twice as soon as these are too many to be broadcast."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.durable import cut, release
from .cooccur import VOCABULARY, doc_freq

#: Cells of a strip, pairs made at once, pairs sorted at once, tiles of an interval at least, postings of an interval that ask for one tile more.
CELLS, CHUNK, SORTED, TILES, POSTINGS = 1 << 22, 1 << 22, 1 << 20, 16, 1 << 22
#: Expected pairs that ask for one task more; a task counts its tiles one after the other.
PAIRS = 1 << 24
#: Rows of a partition whose keywords are gathered before they are exchanged.
GATHERED = 1 << 20
#: Named pairs that a task returns at once.
NAMED = 1 << 17
_DOC = 1 << 32


def places(p: DataFrame, min_df: int) -> DataFrame:
    """(interval_id, keyword, df, place): the keywords of ``min_df`` posts or more by rising frequency, from 0."""
    order = Window.partitionBy("interval_id").orderBy("df", "keyword")
    return cut(doc_freq(p, min_df).withColumn("place", (F.row_number().over(order) - 1).cast("int")))


def _postings(p: DataFrame) -> DataFrame:
    """(interval_id, keyword, posts): the posts of each keyword, gathered over ``GATHERED`` rows of a partition."""

    def told(held):
        t = pa.Table.from_batches(held).combine_chunks()
        interval, keyword = (t.column(i).combine_chunks().dictionary_encode() for i in (0, 2))
        which, word = (x.indices.to_numpy().astype(np.int64) for x in (interval, keyword))
        key = which * len(keyword.dictionary) + word
        order = np.argsort(key, kind="stable")
        first = np.flatnonzero(np.diff(key[order], prepend=-1))
        posts = t.column(1).combine_chunks().take(pa.array(order))
        lists = pa.ListArray.from_arrays(pa.array(np.append(first, len(order)), pa.int32()), posts)
        names = (x.dictionary.take(pa.array(i[order[first]])) for x, i in ((interval, which), (keyword, word)))
        return pa.RecordBatch.from_arrays([*names, lists], names=["interval_id", "keyword", "posts"])

    def run(batches):
        held, rows = [], 0
        for batch in batches:
            held.append(batch)
            rows += batch.num_rows
            if rows >= GATHERED:
                yield told(held)
                held, rows = [], 0
        if rows:
            yield told(held)

    kind = lambda c: p.schema[c].dataType.simpleString()
    rows = p.select("interval_id", "post_id", "keyword").where("interval_id is not null and keyword is not null")
    return rows.mapInArrow(run, f"interval_id {kind('interval_id')}, keyword {kind('keyword')}, posts array<{kind('post_id')}>")


def _lists(placed: DataFrame) -> DataFrame:
    """(interval_id, post_id, places): the places of every post, ascending."""
    return placed.groupBy("interval_id", "post_id").agg(F.array_sort(F.array_distinct(F.collect_list("place"))).alias("places"))


class Layout:
    """What a task must know of an interval: frequencies by place (as runs), the number of posts, last partners, tiles."""

    def __init__(self, frequencies: list[tuple[int, int]], n: int, min_rho: float | None, first_tile: int):
        dfs, counts = (np.array(x, np.int64) for x in zip(*sorted(frequencies), strict=True))
        self.n, self.dfs, self.starts, self.first_tile = n, dfs, np.concatenate(([0], np.cumsum(counts))), first_tile
        size = int(self.starts[-1])
        self.run_of = np.repeat(np.arange(len(dfs), dtype=np.int32), counts)
        last = np.full(len(dfs), size, np.int64)
        if min_rho is not None and min_rho > 0:
            odds = dfs / np.maximum(n - dfs, 0.5)
            # A little more than the bound, so that rounding takes no pair away.
            last = self.starts[np.searchsorted(odds, odds / min_rho**2 * (1 + 1e-9), "right")]
        self.last = last
        after = np.concatenate((np.cumsum((dfs * counts)[::-1])[::-1], [0]))
        classes = np.searchsorted(self.starts, last)
        work = dfs * counts * (np.maximum(after[:-1] - after[np.minimum(classes, len(dfs))], 0) / max(n, 1) + 1)
        tiles = max(TILES, int((dfs * counts).sum()) // POSTINGS)
        self.expected = float(work.sum())
        # Equal shares of the expected pairs; within a run of equal frequencies they are spread evenly.
        at = np.interp(np.arange(1, tiles) / tiles, np.concatenate(([0], np.cumsum(work))) / work.sum(), self.starts)
        self.bounds = np.unique(np.concatenate(([0], at.astype(np.int64), [size])))
        if len(self.bounds) < 2:
            self.bounds = np.array([0, max(size, 1)])

    def tiles(self) -> int:
        return len(self.bounds) - 1

    def run(self, place):
        """Number of the frequency run of each place."""
        return self.run_of[place]


def tasks(layouts: dict[int, Layout], least: int) -> int:
    """Tasks that share the tiles: one for ``PAIRS`` expected pairs, ``least`` at least, no more than there are tiles."""
    wanted = max(least, int(sum(x.expected for x in layouts.values())) // PAIRS)
    return max(1, min(wanted, sum(x.tiles() for x in layouts.values()), 2000))


def _suffixes(ids: np.ndarray, doc: np.ndarray, layout: Layout):
    """(tile, from, to) of every suffix that a tile needs: from a post's first place in the tile to its last partner."""
    tile = np.searchsorted(layout.bounds, ids, "right") - 1
    new = np.ones(len(ids), bool)
    new[1:] = (tile[1:] != tile[:-1]) | (doc[1:] != doc[:-1])
    at = np.flatnonzero(new)
    reach = layout.last[layout.run(layout.bounds[tile[at] + 1] - 1)]
    to = np.searchsorted(doc * _DOC + ids, doc[at] * _DOC + reach)
    keep = to - at > 1
    return tile[at][keep], at[keep], to[keep]


def _spread(start: np.ndarray, length: np.ndarray) -> np.ndarray:
    """start, start + 1, ... of ``length`` numbers each, in one array."""
    ends = np.cumsum(length)
    kind = np.int32 if len(ends) and max(int(ends[-1]), int(start.max()) + int(length.max())) < 1 << 31 else np.int64
    out = np.repeat((start - (ends - length)).astype(kind), length)
    out += np.arange(len(out), dtype=kind)
    return out


def _told(ids: np.ndarray, lengths: np.ndarray) -> bytes:
    """Ascending lists of places as bytes: the number of lists, their lengths, and the steps between places, 7 bits a byte."""
    steps, first = np.diff(ids, prepend=0), np.cumsum(lengths) - lengths
    steps[first] = ids[first]
    values = np.concatenate((lengths, steps)).astype(np.uint32)
    size = np.ones(len(values), np.int64)
    for bits in (7, 14, 21, 28):
        size += values >= 1 << bits
    at = np.cumsum(size) - size
    out = np.empty(int(size.sum()), np.uint8)
    for k in range(int(size.max())):
        here = np.flatnonzero(size > k)
        out[at[here] + k] = (values[here] >> np.uint32(7 * k)) & 127 | (size[here] > k + 1).astype(np.uint32) << 7
    return np.array([len(lengths)], "<i4").tobytes() + out.tobytes()


def _heard(blob: bytes) -> tuple[np.ndarray, np.ndarray]:
    """The lists of :func:`_told`: (ids, lengths)."""
    n, data = int(np.frombuffer(blob, "<i4", 1)[0]), np.frombuffer(blob, np.uint8, offset=4)
    end = np.flatnonzero(data < 128)
    at = np.concatenate(([0], end[:-1] + 1))
    values = (data[at] & 127).astype(np.int64)
    for k in range(1, 5):
        here = np.flatnonzero(end - at >= k)
        values[here] |= (data[at[here] + k] & 127).astype(np.int64) << 7 * k
    lengths = values[:n]
    total = np.cumsum(values[n:])
    first = np.cumsum(lengths) - lengths
    before = total[first] - values[n:][first]
    return (total - np.repeat(before, lengths)).astype("<i4"), lengths


def _split(layouts: dict[int, Layout]):
    def run(batches):
        for batch in batches:
            lists = batch.column(1).combine_chunks() if isinstance(batch.column(1), pa.ChunkedArray) else batch.column(1)
            offsets = lists.offsets.to_numpy().astype(np.int64)
            ids, which = lists.values.to_numpy()[offsets[0] : offsets[-1]].astype(np.int64), batch.column(0).to_numpy()
            sizes = np.diff(offsets)
            doc = np.repeat(np.arange(len(sizes)), sizes)
            tiles, blobs = [], []
            for itv in np.unique(which).tolist():
                mine = which[doc] == itv
                own, of = ids[mine], doc[mine]
                tile, start, to = _suffixes(own, of, layouts[itv])
                order = np.argsort(tile, kind="stable")
                tile, start, length = tile[order], start[order], (to - start)[order]
                edges = np.flatnonzero(np.diff(tile, prepend=-1, append=-1)) if len(tile) else [0]
                for a, b in zip(edges[:-1], edges[1:], strict=True):
                    body = own[_spread(start[a:b], length[a:b])]
                    tiles.append(layouts[itv].first_tile + int(tile[a]))
                    blobs.append(_told(body, length[a:b]))
            if tiles:
                yield pa.RecordBatch.from_arrays([pa.array(tiles, pa.int32()), pa.array(blobs, pa.binary())], names=["tile", "posts"])

    return run


def _spelled(layouts: dict[int, Layout]):
    """(interval_id, place, keyword) -> (tile, words): the words of the places that each tile counts, as Arrow streams."""

    def run(batches):
        for batch in batches:
            which, place, names = batch.column(0).to_numpy(), batch.column(1).to_numpy(), batch.column(2)
            tiles, blobs = [], []
            for itv in np.unique(which).tolist():
                layout, mine = layouts[itv], np.flatnonzero(which == itv)
                for t in range(layout.tiles()):
                    lo, hi = int(layout.bounds[t]), int(layout.bounds[t + 1])
                    at = mine[(place[mine] >= lo) & (place[mine] < layout.last[layout.run(hi - 1)])]
                    if len(at):
                        told = pa.RecordBatch.from_arrays([pa.array(place[at].astype(np.int32)), names.take(pa.array(at))], names=["place", "word"])
                        sink = pa.BufferOutputStream()
                        with pa.ipc.new_stream(sink, told.schema) as out:
                            out.write_batch(told)
                        tiles.append(layout.first_tile + t)
                        blobs.append(sink.getvalue().to_pybytes())
            if tiles:
                yield pa.RecordBatch.from_arrays([pa.array(tiles, pa.int32()), pa.array(blobs, pa.binary())], names=["tile", "words"])

    return run


class Words:
    """The words of a tile's places, from ``lo`` on, and their order."""

    def __init__(self, blobs: list[bytes], lo: int):
        told = pa.concat_tables([pa.ipc.open_stream(b).read_all() for b in blobs]).combine_chunks()
        place, self.lo = told["place"].to_numpy(), lo
        self.words = told["word"].combine_chunks().take(pa.array(np.argsort(place)))
        self.words = self.words.combine_chunks() if isinstance(self.words, pa.ChunkedArray) else self.words
        self.order = np.empty(len(place), np.int32)
        self.order[pc.sort_indices(self.words).to_numpy()] = np.arange(len(place), dtype=np.int32)

    def batches(self, itv, a, b, co, da, db):
        """Pairs of places as pairs of words u < v, ``NAMED`` at a time."""
        for at in range(0, len(a), NAMED):
            x, y, c, m, n = (z[at : at + NAMED] for z in (a, b, co, da, db))
            x, y = x - self.lo, y - self.lo
            first = self.order[x] < self.order[y]
            u, v = (self.words.take(pa.array(z)) for z in (np.where(first, x, y), np.where(first, y, x)))
            counts = (pa.array(z.astype(np.int64)) for z in (c, np.where(first, m, n), np.where(first, n, m)))
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(x), itv, np.int32)), u, v, *counts], names=["interval_id", *_NAMES["named"]])


def strips(ids: np.ndarray, lengths: np.ndarray, layout: Layout, lo: int, hi: int, least: float = 0.0):
    """(u, v, co) arrays of all pairs of places with ``lo`` <= u < ``hi`` and u < v <= last partner of u.

    ``least`` (the smallest correlation asked for) lets counts below ``least`` * df(u) be skipped, which cannot reach it."""
    doc = np.repeat(np.arange(len(lengths), dtype=np.int64), lengths)
    at = np.flatnonzero(ids < hi)
    at = at[np.argsort(ids[at], kind="stable")]
    u = ids[at].astype(np.int64)
    run = layout.run(u)
    count = np.searchsorted(doc * _DOC + ids, doc[at] * _DOC + layout.last[run]) - at - 1
    keep = count > 0
    at, u, run, count = at[keep], u[keep], run[keep], count[keep]
    made = np.concatenate(([0], np.cumsum(count)))
    a = 0
    while a < len(u):
        first = int(u[a])
        # Rows with few pairs are taken many at a time and sorted; others while their rectangle fits in an array of counts.
        b = int(np.searchsorted(u, u[min(len(u), int(np.searchsorted(made, made[a] + SORTED, "right"))) - 1]))
        b = b if b > a else int(np.searchsorted(u, first + 1))
        cells, width = _rectangle(u, run, layout, a, b)
        dense = int(made[b] - made[a]) * 10 > cells or cells >= 1 << 32
        if dense:
            b = int(np.searchsorted(u, first + max(1, CELLS // width)))
            cells, width = _rectangle(u, run, layout, a, b)
            while u[b - 1] > first and cells > 2 * CELLS:
                b = int(np.searchsorted(u, first + (int(u[b - 1]) - first + 1) // 2))
                cells, width = _rectangle(u, run, layout, a, b)
        limit = max(1, int(least * layout.dfs[run[a]] * (1 - 1e-9)))
        total, kind, c = None, np.uint32 if cells < 1 << 32 else np.int64, a
        while c < b:  # a chunk at a time; one row of a post is never longer than its list
            e = min(b, max(c + 1, int(np.searchsorted(made, made[c] + CHUNK, "right")) - 1)) if dense else b
            # Sums below zero wrap around and come right with the place added.
            key = np.repeat(((u[c:e] - first) * width - first).astype(kind), count[c:e])
            key += ids[_spread(at[c:e] + 1, count[c:e])].astype(kind)
            c = e
            if dense:
                some = np.bincount(key, minlength=cells)
                total = some if total is None else np.add(total, some, out=total)
        if dense:
            key = np.flatnonzero(total >= limit)
            co = total[key]
        else:
            key.sort()
            new = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
            co = np.diff(new, append=len(key))
            key = key[new]
            if limit > 1:
                key, co = key[co >= limit], co[co >= limit]
        row = key // key.dtype.type(width)
        key -= row * key.dtype.type(width)
        yield row.astype(np.int64) + first, key.astype(np.int64) + first, co
        a = b


def _rectangle(u, run, layout: Layout, a: int, b: int) -> tuple[int, int]:
    """Cells and width of the rows from ``u[a]`` to ``u[b - 1]``; the last partner rises with the place."""
    width = int(layout.last[run[b - 1]]) - int(u[a])
    return (int(u[b - 1]) - int(u[a]) + 1) * width, width


def measures(co, du, dv, n):
    """chi-square and correlation, in the order of operations of :mod:`association`; nan where a marginal is n."""
    a, b, c, n = du.astype(np.float64), dv.astype(np.float64), co.astype(np.float64), float(n)
    q, z = n * c - a * b, a * b * (n - a) * (n - b)
    with np.errstate(divide="ignore", invalid="ignore"):
        z = np.where(z > 0, z, np.nan)
        return n * q * q / z, q / np.sqrt(z)


def _profile(run_u, run_v, co):
    """Distinct (run of u, run of v, co) and how often each occurs."""
    lo_u, lo_v = int(run_u.min()), int(run_v.min())
    wide, deep = int(run_v.max()) - lo_v + 1, int(co.max()) + 1
    key = ((run_u - lo_u) * wide + run_v - lo_v) * deep + co
    if (int(run_u.max()) - lo_u + 1) * wide * deep <= max(1 << 16, 4 * len(key)):
        times = np.bincount(key)
        key = np.flatnonzero(times)
        times = times[key]
    else:
        key = np.sort(key)
        new = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
        times, key = np.diff(new, append=len(key)), key[new]
    return key // (wide * deep) + lo_u, key // deep % wide + lo_v, key % deep, times


_NAMES = {"pairs": ("a", "b", "co", "da", "db"), "profiles": ("du", "dv", "co", "pairs"), "degrees": ("place", "degree"), "named": ("u", "v", "co", "du", "dv")}


def _count(layouts: dict[int, Layout], form: str, min_chi2: float | None, min_rho: float | None):
    owners = {x.first_tile + t: (itv, t) for itv, x in layouts.items() for t in range(x.tiles())}

    def solve(tile, blobs, spelled):
        if not blobs:  # words of a tile without a pair
            return
        itv, t = owners[tile]
        layout = layouts[itv]
        lo, hi = int(layout.bounds[t]), int(layout.bounds[t + 1])
        ids, lengths = (np.concatenate(x) for x in zip(*map(_heard, blobs), strict=True))
        degree = np.zeros(int(layout.starts[-1]), np.int64) if form == "degrees" else None
        names = Words(spelled, lo) if form == "named" else None
        for u, v, co in strips(ids, lengths, layout, lo, hi, min_rho or 0.0):
            ru, rv = layout.run(u), layout.run(v)
            if form == "profiles":
                ru, rv, co, times = _profile(ru, rv, co) if len(co) else (ru, rv, co, co)
            du, dv = layout.dfs[ru], layout.dfs[rv]
            if min_chi2 is not None or min_rho is not None:
                chi2, rho = measures(co, du, dv, layout.n)
                keep = ~np.isnan(rho)
                keep &= (chi2 > min_chi2) if min_chi2 is not None else True
                keep &= (rho > min_rho) if min_rho is not None else True
                u, v, co, du, dv = (x[keep] if len(x) == len(keep) else x for x in (u, v, co, du, dv))
                times = times[keep] if form == "profiles" else None
            if form == "degrees":
                degree += np.bincount(u, minlength=len(degree)) + np.bincount(v, minlength=len(degree))
            elif form == "named":
                yield from names.batches(itv, u, v, co, du, dv)
            elif len(co):
                yield _batch(itv, form, (du, dv, co, times) if form == "profiles" else (u, v, co, du, dv))
        if form == "degrees":
            some = np.flatnonzero(degree)
            yield _batch(itv, form, (some, degree[some]))

    def run(batches):
        held, blobs, spelled = None, [], []
        for batch in batches:
            rows = [c.to_pylist() for c in batch.columns]
            for tile, blob, words in zip(rows[0], rows[1], rows[2] if form == "named" else [None] * len(rows[0]), strict=True):
                if tile != held:
                    yield from solve(held, blobs, spelled)
                    blobs, spelled = [], []
                held = tile
                if blob is not None:
                    blobs.append(blob)
                if words is not None:
                    spelled.append(words)
        yield from solve(held, blobs, spelled)

    return run


def _batch(itv, form, columns):
    arrays = [pa.array(np.full(len(columns[0]), itv, np.int32)), *[pa.array(x.astype(np.int64)) for x in columns]]
    return pa.RecordBatch.from_arrays(arrays, names=["interval_id", *_NAMES[form]])


def tiled(p: DataFrame, n: DataFrame, min_df: int = 1, form: str = "pairs", min_chi2: float | None = None, min_rho: float | None = None) -> tuple[DataFrame, DataFrame]:
    """(counts, words): the counts of one form, and the keywords by place.

    ``pairs``: (interval_id, a, b, co, da, db), a pair of places with their frequencies; ``profiles``: (interval_id, du, dv, co,
    pairs), how many pairs have these counts; ``degrees``: (interval_id, place, degree), edges at each place, to be added up;
    ``named``: (interval_id, u, v, co, du, dv), a pair of keywords u < v with their frequencies.
    Pairs not strictly above the given thresholds are dropped where they are counted."""
    spark, words = p.sparkSession, places(p, min_df)
    small = words.count() <= VOCABULARY
    words = F.broadcast(words) if small else words
    totals = {r.interval_id: r.n for r in n.where("interval_id is not null").collect()}  # one row per interval
    runs: dict[int, list] = {}
    for r in words.groupBy("interval_id", "df").agg(F.count("*").alias("c")).collect():  # one row per frequency in use
        if r.interval_id in totals:
            runs.setdefault(r.interval_id, []).append((r.df, r.c))
    layouts, tiles = {}, 0
    for itv in sorted(runs):
        layouts[itv] = Layout(runs[itv], totals[itv], min_rho, tiles)
        tiles += layouts[itv].tiles()
    schema = ", ".join(["interval_id int", *[f"{c} {'string' if c in ('u', 'v') else 'long'}" for c in _NAMES[form]]])
    if not layouts:
        return spark.createDataFrame([], schema), words
    if small:
        lists = _lists(p.join(words, ["interval_id", "keyword"]).select("interval_id", "post_id", "place"))
    else:  # the join is an exchange of all postings: a keyword travels once for many posts, and its files are not kept beside the tiles
        release(spark, settle=True)
        met = _postings(p).join(words, ["interval_id", "keyword"])
        lists = cut(_lists(met.select("interval_id", "place", F.explode("posts").alias("post_id"))))
        release(spark, settle=True)
    parts = lists.where(F.col("interval_id").isin(list(layouts))).select(F.col("interval_id").cast("int"), "places").mapInArrow(_split(layouts), "tile int, posts binary")
    if form == "named":
        named = words.where(F.col("interval_id").isin(list(layouts))).select(F.col("interval_id").cast("int"), "place", "keyword")
        parts = parts.unionByName(named.mapInArrow(_spelled(layouts), "tile int, words binary"), allowMissingColumns=True)
    dealt = parts.repartition(tasks(layouts, 4 * spark.sparkContext.defaultParallelism), "tile").sortWithinPartitions("tile")
    return dealt.mapInArrow(_count(layouts, form, min_chi2, min_rho), schema), words


def marked_pairs(p: DataFrame, n: DataFrame, min_df: int = 1, min_chi2: float | None = None, min_rho: float | None = None) -> DataFrame:
    """(interval_id, u, v, co, du, dv) with u < v, as of :func:`cooccur.marked_pairs`, counted by tiles."""
    if min_rho is None:  # most pairs are kept
        return tiled(p, n, min_df, "named", min_chi2)[0]
    told, words = tiled(p, n, min_df, "pairs", min_chi2, min_rho)
    name = lambda i, c: words.select("interval_id", F.col("place").cast("long").alias(i), F.col("keyword").alias(c))
    both = told.join(name("a", "x"), ["interval_id", "a"]).join(name("b", "y"), ["interval_id", "b"])
    first = F.col("x") < F.col("y")
    return both.select("interval_id", F.least("x", "y").alias("u"), F.greatest("x", "y").alias("v"), "co", F.when(first, F.col("da")).otherwise(F.col("db")).alias("du"), F.when(first, F.col("db")).otherwise(F.col("da")).alias("dv"))
