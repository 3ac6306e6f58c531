"""Long repeats across a corpus: byte strings by suffix arrays, word sequences by suffix trees.

Both find every window (a fixed number of consecutive symbols of one document) whose symbol
sequence also starts anywhere else; or, keeping the first copy, that starts before.  Suffixes are dealt out so that equal windows meet and
nothing else travels:

* Each window is keyed by the smallest hash among its short grams.  Neighbouring windows
  mostly share that key, so a run of them forms one *slice* of text; equal windows have
  equal keys wherever they occur.  One small row per slice (key, 128-bit digest, position)
  is all that a first aggregation needs.
* Keys seen once hold no repeat and go, but for a slice whose own windows may be equal.  Slices that occur verbatim more than once are
  repeats throughout; they are counted with partial aggregation, so groups of copies of any
  size cost one row a task.
* Only where one key has *different* slices does text travel, one representative each, and
  a kernel works on the suffixes of each such group: a suffix array with longest previous
  and next factors for bytes, top-down suffix subtrees for words.
* A group of more than ``GROUP_SLICES`` is refined: its slices are cut again by grams twice as
  long, and so on until groups fit or the grams are as long as windows (then a group holds
  one window, in runs of different lengths).  So no task holds an unbounded group.

Documents are told apart by doc_id and text hash; equal rows get equal results.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .scratch import small_batches, stored

#: Distinct slices of one key that a task holds at once; beyond it the group is refined.
GROUP_SLICES = 4000
#: Windows in a slice at most, so that periodic text cannot make one row unbounded.
SLICE_WINDOWS = 1024
#: Symbols and groups that a kernel call gathers.
KERNEL_SYMBOLS, KERNEL_GROUPS = 400_000, 120
#: Bytes that the first ranking packs into an integer, below 7 bits for the group.
PACKED = 7

SLICE_FIELDS = "h bigint, d1 bigint, d2 bigint, start bigint, n int, again boolean"
KEY = ["h", "d1", "d2", "n"]
PLACE = ["doc_id", "tk", "start"]


# ---------------------------------------------------------------- slices of a buffer

def slice_runs(rollers, starts_of_row: np.ndarray, window: int, gram: int):
    """Runs of neighbouring windows with one key, over rows laid back to back.

    starts_of_row: first symbol of each row, and the total at the end.
    Gives row, first symbol (absolute), windows, key and two digests of each run, and whether
    its own windows may repeat each other."""
    first, second = rollers
    total = int(starts_of_row[-1])
    grams = first.grams(gram)
    keys = K.sliding_min(grams, window - gram + 1)  # of the window at each symbol
    rows = np.repeat(np.arange(len(starts_of_row) - 1), np.maximum(np.diff(starts_of_row) - window + 1, 0))
    if not len(rows):
        empty = np.zeros(0, np.int64)
        return empty, empty, empty, *[empty.view(np.uint64)] * 3, empty.astype(bool)
    before = np.concatenate([[0], np.cumsum(np.maximum(np.diff(starts_of_row) - window + 1, 0))])
    at = np.arange(len(rows)) - before[rows] + starts_of_row[rows]
    value = keys[at]
    new = np.ones(len(rows), dtype=bool)
    new[1:] = (value[1:] != value[:-1]) | (rows[1:] != rows[:-1])
    run_at = np.flatnonzero(new)
    n = np.diff(np.append(run_at, len(rows)))
    if (n > SLICE_WINDOWS).any():  # cut long runs, counted from the start of each
        pieces = -(-n // SLICE_WINDOWS)
        within = np.arange(pieces.sum()) - np.repeat(np.cumsum(pieces) - pieces, pieces)
        run_at, n = np.repeat(run_at, pieces) + within * SLICE_WINDOWS, np.repeat(n, pieces) - within * SLICE_WINDOWS
        n = np.minimum(n, SLICE_WINDOWS)
    s = at[run_at]
    e = np.minimum(s + n - 1 + window, total)
    return rows[run_at], s, n, value[run_at], first.ranges(s, e), second.ranges(s, e), gram_recurs(grams, keys, s, e - gram, value[run_at], window - gram + 1)


def gram_recurs(grams, keys, lo, hi, value, w) -> np.ndarray:
    """Whether the key of each run occurs more than once among the grams at lo to hi: else no
    two windows of the run can be equal.  Only grams that are the least of a window count."""
    widest = np.concatenate([np.zeros(w - 1, np.uint64), keys, np.zeros(w - 1, np.uint64)])
    least = np.flatnonzero(~K.sliding_min(~widest, w)[: len(grams)] == grams)
    a, b = np.searchsorted(least, lo), np.searchsorted(least, hi, side="right")
    count = b - a
    run = np.repeat(np.arange(len(lo)), count)
    at = np.arange(len(run)) - np.repeat(np.cumsum(count) - count, count) + np.repeat(a, count)
    return np.bincount(run, weights=grams[least[at]] == value[run], minlength=len(lo)) > 1


class ByteSymbols:
    """Each byte of the UTF-8 text is a symbol."""

    kind = pa.binary()

    def __init__(self):
        self.power = K.PowerCache()
        self.codes = K.symbol_codes(11), K.symbol_codes(12)

    def load(self, data: np.ndarray, offsets: np.ndarray):
        tables = self.power(len(data))
        return [K.Roller(c[data], t) for c, t in zip(self.codes, tables, strict=True)], offsets

    def cut(self, text: bytes, spans: list[tuple[int, int]]) -> list:
        return [text[a:b] for a, b in spans]

    def decode(self, value: bytes) -> np.ndarray:
        return np.frombuffer(value, dtype=np.uint8).astype(np.uint64)


class WordSymbols(ByteSymbols):
    """Each word is a symbol, given by a 64-bit hash of its bytes."""

    def load(self, data: np.ndarray, offsets: np.ndarray):
        start, end, first = K.words(data, offsets)
        tables = self.power(len(data))
        codes = [K.Roller(c[data], t).ranges(start, end) for c, t in zip(self.codes, tables, strict=True)]
        return [K.Roller(c, t) for c, t in zip(codes, tables, strict=True)], first

    def cut(self, text: bytes, spans: list[tuple[int, int]]) -> list:
        data = np.frombuffer(text, dtype=np.uint8)
        start, end, _ = K.words(data, np.array([0, len(data)]))
        codes = K.Roller(self.codes[0][data], self.power(len(data))[0]).ranges(start, end)
        return [codes[a:b].tobytes() for a, b in spans]

    def decode(self, value: bytes) -> np.ndarray:
        return np.frombuffer(value, dtype=np.uint64)


def slicer(symbols: type, window: int, gram: int) -> Callable:
    """A mapInArrow function from (doc_id, tk, text) to the slices of each document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        load = symbols().load
        for batch in batches:
            ids, tk = batch.column(0), batch.column(1)
            for lo, _, data, offsets in K.utf8_chunks(batch.column(2)):
                rollers, firsts = load(data, offsets)
                row, s, n, key, d1, d2, again = slice_runs(rollers, firsts, window, gram)
                if len(row):
                    take = pa.array(row + lo)
                    yield pa.RecordBatch.from_arrays(
                        [ids.take(take), tk.take(take), *(pa.array(K.signed(x)) for x in (key, d1, d2)), pa.array(s - firsts[row]), pa.array(n.astype(np.int32)), pa.array(again)],
                        names=["doc_id", "tk", "h", "d1", "d2", "start", "n", "again"],
                    )

    return run


def cutter(symbols: type, window: int) -> Callable:
    """A mapInArrow function from (doc_id, tk, text, slices wanted of it) to the symbols of
    each slice."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cut = symbols().cut
        for batch in batches:
            for i, (text, wanted) in enumerate(zip(batch.column(2), batch.column(3), strict=True)):
                wanted = wanted.as_py()
                got = cut((text.as_py() or "").encode(), [(x["start"], x["start"] + x["n"] - 1 + window) for x in wanted])
                own = pa.array([i] * len(wanted), pa.int64())
                yield pa.RecordBatch.from_arrays(
                    [pa.array([x[k] for x in wanted], t) for k, t in (("h", pa.int64()), ("d1", pa.int64()), ("d2", pa.int64()), ("n", pa.int32()), ("kinds", pa.int64()))]
                    + [batch.column(0).take(own), batch.column(1).take(own), pa.array([x["start"] for x in wanted], pa.int64()), pa.array(got, pa.binary())],
                    names=[*KEY, "kinds", *PLACE, "body"],
                )

    return run


def refiner(symbols: type, window: int, gram: int) -> Callable:
    """A mapInArrow function from the slices of oversized groups to slices of longer grams:
    the key of each slice (p_...), where in it the new one starts (off), its place in the
    document, key, digests and symbols."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sym, salt = symbols(), K.symbol_codes(13)[:2]
        for batch in batches:
            cols = [batch.column(c) for c in KEY]
            for i, (h, start, body) in enumerate(zip(cols[0].to_pylist(), batch.column("start").to_pylist(), batch.column("body").to_pylist(), strict=True)):
                symbols_ = sym.decode(body)
                codes = K.mix(symbols_ + salt[0])
                tables = sym.power(len(codes))
                rollers = [K.Roller(c, t) for c, t in zip((codes, codes ^ salt[1]), tables, strict=True)]
                _, s, n, key, d1, d2, again = slice_runs(rollers, np.array([0, len(codes)]), window, gram)
                key = K.mix(key ^ np.uint64(h & (2**64 - 1)))  # groups stay apart
                width = len(body) // len(codes)
                own = pa.array([i] * len(s), pa.int64())
                yield pa.RecordBatch.from_arrays(
                    [c.take(own) for c in cols]
                    + [pa.array(K.signed(x)) for x in (key, d1, d2)]
                    + [pa.array(n.astype(np.int32)), pa.array(again), batch.column("doc_id").take(own), batch.column("tk").take(own), pa.array(s + start), pa.array(s)]
                    + [pa.array([body[a * width : (a + k - 1 + window) * width] for a, k in zip(s.tolist(), n.tolist(), strict=True)], pa.binary())],
                    names=[*(f"p_{c}" for c in KEY), *KEY, "again", *PLACE, "off", "body"],
                )

    return run


def whole_groups(batches: Iterator[pa.RecordBatch], decode: Callable) -> Iterator[tuple]:
    """Gathers sorted rows (h, d1, d2, n, body) into calls of whole groups of h."""
    held: list[tuple] = []
    size = groups = 0
    for batch in batches:
        for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if held and row[0] != held[-1][0]:
                groups += 1
                if size >= KERNEL_SYMBOLS or groups >= KERNEL_GROUPS:
                    yield held
                    held, size, groups = [], 0, 0
            if held and row[:4] == held[-1][:4]:
                continue  # equal rows of the input give the same slice again
            held.append((*row[:4], decode(row[4])))
            size += len(held[-1][4])
    if held:
        yield held


def marker(symbols: type, window: int, repeated: Callable, keep_first: bool) -> Callable:
    """A mapInArrow function over the slices of whole groups, in the order of their places:
    which of each one's windows repeat in its group (keep_first: were there before), as
    alternating run starts and ends."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for held in whole_groups(batches, symbols().decode):
            lengths = np.array([len(x[4]) for x in held])
            begin = np.concatenate([[0], np.cumsum(lengths)])
            group = np.cumsum(np.r_[0, [a[0] != b[0] for a, b in zip(held, held[1:], strict=False)]])
            hit = repeated(np.concatenate([x[4] for x in held]), begin, group, window, keep_first)
            out = [runs_of(hit[a : a + x[3]]) for a, x in zip(begin, held, strict=False)]
            yield pa.RecordBatch.from_arrays(
                [pa.array([x[i] for x in held], t) for i, t in enumerate((pa.int64(), pa.int64(), pa.int64(), pa.int32()))] + [pa.array(out, pa.list_(pa.int32()))],
                names=[*KEY, "hits"],
            )

    return run


def runs_of(hit: np.ndarray) -> np.ndarray:
    edge = np.diff(np.concatenate([[0], hit.astype(np.int8), [0]]))
    return np.flatnonzero(edge).astype(np.int32)


# ---------------------------------------------------------------- suffix array and LPF

def dense(keys: np.ndarray) -> np.ndarray:
    return np.unique(keys, return_inverse=True)[1].astype(np.int64)


def prefix_ranks(text: np.ndarray, begin: np.ndarray, group: np.ndarray, depth: int) -> dict[int, np.ndarray]:
    """Ranks of all suffixes by the first s symbols, for s doubling up to half the depth at
    least.  Suffixes of different groups never rank alike.  A rank that reaches past the end
    of its slice means nothing; windows that lie inside their slices never look at one."""
    n = len(text)
    owner = group[np.repeat(np.arange(len(begin) - 1), np.diff(begin))].astype(np.uint64)
    size = PACKED if depth >= PACKED and int(text.max(initial=0)) < 256 and int(owner.max(initial=0)) < 128 else 1
    if size == 1:
        rank = dense(owner.astype(np.int64) * (n + 1) + dense(text))
    else:  # group and several bytes make one integer
        packed = owner << np.uint64(8 * size)
        for i in range(size):
            packed[: n - i] |= text[i:] << np.uint64(8 * (size - 1 - i))
        rank = dense(packed)
    ranks = {size: rank}
    while size * 2 < depth:
        after = np.zeros(n, dtype=np.int64)
        after[: n - size] = rank[size:]
        rank = dense(rank * (n + 1) + after)
        size *= 2
        ranks[size] = rank
    return ranks


def suffix_array(text: np.ndarray, ranks: dict[int, np.ndarray], at: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """The given suffixes in order of their first ``depth`` symbols (ties by position), and
    each one's common prefix with the one before, up to that depth."""
    top = max(ranks)
    order = np.lexsort((at, ranks[top][at + max(depth - top, 0)], ranks[top][at]))
    sa = at[order]
    lcp = np.zeros(len(sa), dtype=np.int64)
    if len(sa) > 1:
        a, b = sa[1:], sa[:-1]
        got = np.zeros(len(a), dtype=np.int64)
        for size in [s for s in sorted(ranks, reverse=True) for _ in range(2 if s == top else 1)] + [1] * (min(ranks) - 1):
            i = np.flatnonzero(got + size <= depth)
            names = ranks[size] if size in ranks else text
            got[i[names[a[i] + got[i]] == names[b[i] + got[i]]]] += size
        lcp[1:] = got
    return sa, lcp


def nearest_smaller(values: np.ndarray, lcp: np.ndarray) -> np.ndarray:
    """For each place the common prefix with the nearest place before it that holds a smaller
    value (0: none), by pointer jumping over places known to be larger."""
    n = len(values)
    link, low = np.arange(-1, n - 1), lcp.copy()
    todo = np.flatnonzero(link >= 0)
    todo = todo[values[link[todo]] > values[todo]]
    while len(todo):
        hop = link[todo]
        low[todo] = np.where(link[hop] < 0, 0, np.minimum(low[todo], low[hop]))
        link[todo] = link[hop]
        todo = todo[(link[todo] >= 0)]
        todo = todo[values[link[todo]] > values[todo]]
    low[link < 0] = 0
    return low


def longest_factors(sa: np.ndarray, lcp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Longest previous and longest next factor of each suffix, in suffix order.

    The best earlier match of a suffix is its nearest neighbour in suffix order, on either
    side, that starts earlier in the text; likewise for later matches."""
    back = np.r_[0, lcp[1:][::-1]] if len(lcp) else lcp  # the same prefixes, read from the end
    out = []
    for values in (sa, -sa):
        out.append(np.maximum(nearest_smaller(values, lcp), nearest_smaller(values[::-1], back)[::-1]))
    return out[0], out[1]


def repeated_by_array(text: np.ndarray, begin: np.ndarray, group: np.ndarray, window: int, keep_first: bool = False) -> np.ndarray:
    """Whether the window at each symbol also starts elsewhere in its group (keep_first:
    starts earlier, so that the first copy stays)."""
    hit = np.zeros(len(text), dtype=bool)
    lengths = np.diff(begin)
    count = np.maximum(lengths - window + 1, 0)
    at = np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count) + np.repeat(begin[:-1], count)
    if len(at) < 2:
        return hit
    sa, lcp = suffix_array(text, prefix_ranks(text, begin, group, window), at, window)
    inside = lcp >= window
    inside[:-1] |= inside[1:]  # the others have no match of that length on any side
    inside = np.flatnonzero(inside)
    if len(inside):
        sa, lcp = sa[inside], np.where(lcp[inside] >= window, lcp[inside], 0)
        earlier, later = longest_factors(sa, lcp)
        hit[sa[(earlier >= window) | (later >= window) & (not keep_first)]] = True
    return hit


# ---------------------------------------------------------------- suffix subtrees

def deep_nodes(text: np.ndarray, begin: np.ndarray, group: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """Builds the subtree of each group from the root down to depth ``window``; gives the
    suffixes below its deep internal nodes and the node of each.

    A node is the set of suffixes that share a prefix.  Prefixes grow by doubling; a node
    with a single suffix is a leaf and is not followed further, so the prefix that settles
    a suffix is as long as its surroundings need."""
    lengths = np.diff(begin)
    count = np.maximum(lengths - window + 1, 0)
    at = np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count) + np.repeat(begin[:-1], count)
    if not len(at):
        return at, at
    node = group[np.repeat(np.arange(len(begin) - 1), count)].astype(np.int64)
    label, size, depth = dense(text), 1, 0  # names of the strings of one size at every symbol
    while depth < window and len(at):
        offset = min(depth, window - size)  # the last string may overlap what is compared
        node = dense(node * (int(label.max()) + 1) + label[at + offset])
        depth = offset + size
        alive = np.bincount(node)[node] > 1
        at, node = at[alive], node[alive]
        if depth == 2 * size and window - depth > size:
            wider = np.zeros_like(label)
            wider[: len(label) - size] = label[size:]
            label = dense(label * (int(label.max()) + 1) + wider)
            size *= 2
    return at, node


def repeated_by_tree(text: np.ndarray, begin: np.ndarray, group: np.ndarray, window: int, keep_first: bool = False) -> np.ndarray:
    hit = np.zeros(len(text), dtype=bool)
    at, node = deep_nodes(text, begin, group, window)
    if keep_first:  # below each deep node, all but the suffix that starts first
        order = np.lexsort((at, node))
        at, node = at[order], node[order]
        at = at[1:][node[1:] == node[:-1]]
    hit[at] = True
    return hit


# ---------------------------------------------------------------- the distributed part

def kinds_of(slices: DataFrame, *more) -> DataFrame:
    """A row for each different slice that is or holds a repeat, or may: its copies, its first
    place, and the number of different slices of its key.

    slices: h, d1, d2, n, again, doc_id, tk, start."""
    kinds = slices.groupBy(*KEY).agg(F.count(F.lit(1)).alias("copies"), F.max("again").alias("again"), F.min(F.struct(*PLACE)).alias("first"), *more)
    keys = kinds.groupBy("h").agg(F.count(F.lit(1)).alias("kinds"), F.sum("copies").alias("total"), F.max("again").alias("any")).where("total > 1 or any")
    return kinds.join(keys.select("h", "kinds"), "h")


def decided(known: DataFrame, bodies: DataFrame, symbols: type, window: int, gram: int, repeated: Callable, keep_first: bool) -> DataFrame:
    """h, d1, d2, n, hits: which windows of the slices repeat; keep_first: which of the first
    copy of each slice were there before (all windows of its other copies were).

    known: what ``kinds_of`` gives.  bodies: h, d1, d2, n, kinds, doc_id, tk, start, body of
    those that share a key with others, or hold repeats."""
    fields = "h bigint, d1 bigint, d2 bigint, n int, hits array<int>"
    last = gram >= window
    small = bodies if last else bodies.where(F.col("kinds") <= GROUP_SLICES)
    found = small.select(*KEY, "body", *PLACE).repartition("h").sortWithinPartitions("h", *PLACE, *KEY[1:]).mapInArrow(marker(symbols, window, repeated, keep_first), fields)
    if not keep_first:
        found = found.unionByName(known.where("copies > 1").select(*KEY, F.array(F.lit(0), F.col("n")).alias("hits")))
    large = bodies.where(F.col("kinds") > GROUP_SLICES)
    if not last and not large.isEmpty():
        longer = min(window, 2 * gram)
        kind = bodies.schema["doc_id"].dataType.simpleString()
        parent = [F.col(f"p_{c}").alias(c) for c in KEY]
        cut = f"p_h bigint, p_d1 bigint, p_d2 bigint, p_n int, h bigint, d1 bigint, d2 bigint, n int, again boolean, doc_id {kind}, tk bigint, start bigint, off bigint, body binary"
        parts = stored(large.select(*KEY, *PLACE, "body").dropDuplicates(KEY).mapInArrow(refiner(symbols, window, longer), cut), "refined")
        finer = stored(kinds_of(parts, F.first("body").alias("body")), "refined-keys")
        open_ = finer.where("kinds > 1 or again").select(*KEY, "kinds", "first.*", "body")
        got = decided(finer, open_, symbols, window, longer, repeated, keep_first)
        found = found.unionByName(on_places(parts, finer, got, keep_first).select(*parent, F.transform("hits", lambda x: x + F.col("off").cast("int")).alias("hits")))
    found = found.where(F.size("hits") > 0)
    return found.groupBy(*KEY).agg(F.flatten(F.collect_list("hits")).alias("hits"))


def on_places(slices: DataFrame, known: DataFrame, found: DataFrame, keep_first: bool) -> DataFrame:
    """slices with the hits of each: of its kind, or, keeping the first copy, all windows of
    other copies than the first."""
    if not keep_first:
        return slices.join(found, KEY)
    kinds = known.select(*KEY, "copies", "first").join(found, KEY, "left").where("copies > 1 or hits is not null")
    here = F.struct(*PLACE).eqNullSafe(F.col("first"))
    return slices.join(kinds, KEY).withColumn("hits", F.when(here, F.coalesce("hits", F.array().cast("array<int>"))).otherwise(F.array(F.lit(0), F.col("n")))).where(F.size("hits") > 0)


def hits(docs: DataFrame, symbols: type, window: int, gram: int, repeated: Callable, keep_first: bool = False) -> DataFrame:
    """Per (doc_id, tk): the windows that start elsewhere too, as (start, runs) pairs.

    docs: doc_id, tk, text."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    slices = stored(docs.mapInArrow(slicer(symbols, window, gram), f"doc_id {kind}, tk bigint, {SLICE_FIELDS}"), "slices")
    known = stored(kinds_of(slices), "repeat-keys")
    wanted = (
        known.where("kinds > 1 or again")
        .groupBy(F.col("first.doc_id").alias("w_id"), F.col("first.tk").alias("w_tk"))
        .agg(F.collect_list(F.struct(*KEY, "kinds", F.col("first.start").alias("start"))).alias("wanted"))
    )
    bodies = docs.join(wanted, docs.doc_id.eqNullSafe(wanted.w_id) & (docs.tk == wanted.w_tk)).select("doc_id", "tk", "text", "wanted")
    bodies = stored(bodies.mapInArrow(cutter(symbols, window), f"h bigint, d1 bigint, d2 bigint, n int, kinds bigint, doc_id {kind}, tk bigint, start bigint, body binary"), "repeat-slices")
    found = decided(known, bodies, symbols, window, gram, repeated, keep_first)
    return on_places(slices, known, found, keep_first).groupBy("doc_id", "tk").agg(F.collect_set(F.struct("start", "hits")).alias("found"))


def covered(found: list | None, n: int, window: int) -> np.ndarray:
    """Which of n symbols lie in a repeated window."""
    edge = np.zeros(n + 1, dtype=np.int64)
    for x in found or ():
        a = np.asarray(x["hits"], dtype=np.int64) + x["start"]
        np.add.at(edge, a[0::2], 1)
        np.add.at(edge, np.minimum(a[1::2] - 1 + window, n), -1)
    return np.cumsum(edge[:n]) > 0


def finish(docs: DataFrame, found: DataFrame, run: Callable, fields: str) -> DataFrame:
    found = found.withColumnsRenamed({"doc_id": "f_id", "tk": "f_tk"})
    joined = docs.join(found, docs.doc_id.eqNullSafe(found.f_id) & (docs.tk == found.f_tk), "left").select("doc_id", "text", "found")
    return joined.mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, {fields}")


def keyed(docs: DataFrame) -> DataFrame:
    return small_batches(docs).select("doc_id", F.xxhash64(F.coalesce("text", F.lit(""))).alias("tk"), F.coalesce("text", F.lit("")).alias("text"))


def strip_byte_repeats(docs: DataFrame, window: int = 400, gram: int = 40, keep_first: bool = False) -> DataFrame:
    """Removes every byte covered by a ``window``-byte string that also starts anywhere else;
    keep_first: that also starts before, in the order of doc_id (null first), then of a hash
    of the text, then of places, so that the first copy stays.

    docs: doc_id, text and any further columns, which are ignored.  Gives one row a document:
    doc_id, n_bytes, n_removed, n_spans (maximal removed runs), kept (bytes) and kept_sha256.
    Null and empty texts, and texts shorter than the window, keep all; repeated rows count as
    occurrences of each other and get equal results (keep_first: as one row); an empty table
    gives no rows."""
    rows = keyed(docs)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for text, found in zip(batch.column(1).to_pylist(), batch.column(2), strict=True):
                body = text.encode()
                gone = covered(found.as_py(), len(body), window)
                kept = np.frombuffer(body, np.uint8)[~gone].tobytes() if gone.any() else body
                edges = np.count_nonzero(np.diff(gone.astype(np.int8), prepend=0) == 1)
                out.append((len(body), len(body) - len(kept), int(edges), kept, hashlib.sha256(kept).hexdigest()))
            cols = list(zip(*out, strict=True)) or [()] * 5
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.string())
            yield pa.RecordBatch.from_arrays([batch.column(0)] + [pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept", "kept_sha256"])

    return finish(rows, hits(rows, ByteSymbols, window, gram, repeated_by_array, keep_first), run, "n_bytes bigint, n_removed bigint, n_spans bigint, kept binary, kept_sha256 string")


def strip_word_repeats(docs: DataFrame, window: int = 35, gram: int = 5, keep_first: bool = False) -> DataFrame:
    """Removes every word covered by a sequence of ``window`` words that also starts elsewhere
    (keep_first: before, in the order of doc_id, a hash of the text, and place).

    Words are runs of bytes other than 0x20 and 0x09-0x0D, unchanged.  Gives one row a
    document: doc_id, n_words, n_removed, kept (the words left, joined by one space) and
    kept_sha256.  Null and empty texts have no words; texts shorter than the window keep all;
    repeated rows count as occurrences of each other; an empty table gives no rows."""
    rows = keyed(docs)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for text, found in zip(batch.column(1).to_pylist(), batch.column(2), strict=True):
                parts, found = text.encode().split(), found.as_py()
                left = [p for p, g in zip(parts, covered(found, len(parts), window), strict=True) if not g] if found else parts
                kept = b" ".join(left)
                out.append((len(parts), len(parts) - len(left), kept.decode(), hashlib.sha256(kept).hexdigest()))
            cols = list(zip(*out, strict=True)) or [()] * 4
            kinds = (pa.int64(), pa.int64(), pa.string(), pa.string())
            yield pa.RecordBatch.from_arrays([batch.column(0)] + [pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=["doc_id", "n_words", "n_removed", "kept", "kept_sha256"])

    return finish(rows, hits(rows, WordSymbols, window, gram, repeated_by_tree, keep_first), run, "n_words bigint, n_removed bigint, kept string, kept_sha256 string")
