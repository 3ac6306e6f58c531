"""Documents whose sets of word shingles overlap: an exact Jaccard join by T-occurrence search.

Two sets of sizes s and t with Jaccard similarity r or more share at least r(s+t)/(1+r)
members.  DivideSkip reads the inverted lists of a set's members: the shortest are merged and
counted, the longest only probed by binary search for what survived.  With as many long lists
as a partner must share, less one, the short ones are the set's rarest members, and any
partner appears in one of them; so only these lists are ever materialised:

1. A sketch of fixed size counts all shingles of all documents.  It only orders them, by
   rough frequency and then hash; the result does not depend on it.
2. Equal sets become one class.  Each class lists its rarest shingles (so many that a partner
   must share one); lists of one class go.
3. Within each list, pairs are compared by size, by their places in the list's order (what
   comes before the first shared list is not shared), and by parity bits of their shingles: the
   bits in which two sets differ are at most the shingles in which they differ, so no pair
   over the threshold is lost.  What passes is verified on the whole sets, again by
   T-occurrence over the inverted lists of the candidates of one class.
4. First each class is tried with its nearest by those bits, then with its nearest of another
   component as long as that finds links, and last every passing pair of different components is verified.  So the
   components are exact, though pairs inside one are not all listed.

A list over ``BLOCK`` is compared block by block; candidates of one class are verified in
blocks, too.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .components import least_labels
from .scratch import small_batches, stored

BUCKETS, PIECE = 1 << 22, 1 << 16
BLOCK, VERIFY_BLOCK = 4096, 512
#: Rounds with the nearest of another component, as long as they find links.
NEAREST_ROUNDS = 2
#: Of 64 bits, 12 hold the row of a chunk and 52 a shingle's hash; a list is named by its
#: level and 47 bits of it (lists that fall together are only compared in vain).
ROW_BITS, HASH_BITS, TOKEN_BITS = np.uint64(12), np.uint64(52), np.uint64(47)
HASH_MASK = np.uint64((1 << 52) - 1)


# ---------------------------------------------------------------- shingles

def lower_table() -> np.ndarray:
    table = np.arange(256, dtype=np.uint8)
    table[65:91] += 32
    return table


class Shingler:
    """52-bit hashes of the word shingles of rows laid back to back (under 4096 of them)."""

    def __init__(self, width: int):
        self.width, self.lower, self.codes, self.power = width, lower_table(), K.symbol_codes(21), K.PowerCache()

    def keys(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Row << 52 | hash of every shingle."""
        w = self.width
        start, end, first = K.words(data, offsets)
        tables = self.power(max(len(data), 1))
        word = K.Roller(self.codes[self.lower[data]], tables[0]).ranges(start, end)
        roll = K.Roller(word, tables[1])
        count = np.diff(first)
        long = np.maximum(count - w + 1, 0)
        row = np.repeat(np.arange(len(count), dtype=np.uint64), long)
        at = np.arange(len(row)) - np.repeat(np.cumsum(long) - long - first[:-1], long)
        short = np.flatnonzero((count > 0) & (count < w))
        return np.concatenate(
            [
                (row << HASH_BITS) | (roll.ranges(at, at + w) >> ROW_BITS),
                (short.astype(np.uint64) << HASH_BITS) | (K.mix(roll.ranges(first[short], first[short + 1]) + count[short].astype(np.uint64)) >> ROW_BITS),
            ]
        )

    def __call__(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(row, hash) of each row's distinct shingles, sorted."""
        keys = np.sort(self.keys(data, offsets))
        new = np.ones(len(keys), dtype=bool)
        new[1:] = keys[1:] != keys[:-1]
        keys = keys[new]
        return (keys >> HASH_BITS).astype(np.int64), keys & HASH_MASK


def sketch(docs: DataFrame, width: int) -> np.ndarray:
    """For each bucket of shingle hashes, how many binary orders its count lies above the
    mean.  A table of fixed size, summed over streams of pieces in bounded memory."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingles, total, held = Shingler(width), np.zeros(BUCKETS, dtype=np.int64), []
        for batch in batches:
            for _, _, data, offsets in K.utf8_chunks(batch.column(0)):
                held.append((shingles.keys(data, offsets) & np.uint64(BUCKETS - 1)).astype(np.int32))
                if sum(map(len, held)) > BUCKETS:
                    total += np.bincount(np.concatenate(held), minlength=BUCKETS)
                    held = []
        if held:
            total += np.bincount(np.concatenate(held), minlength=BUCKETS)
        total = np.minimum(total, 255).astype(np.uint8)
        pieces = [p for p in range(BUCKETS // PIECE) if total[p * PIECE : (p + 1) * PIECE].any()]
        yield pa.RecordBatch.from_arrays([pa.array(pieces, pa.int32()), pa.array([zlib.compress(total[p * PIECE : (p + 1) * PIECE].tobytes(), 1) for p in pieces], pa.binary())], names=["piece", "counts"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        piece, total = None, None

        def row() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([piece], pa.int32()), pa.array([np.minimum(total, 2**32 - 1).astype(np.uint32).tobytes()], pa.binary())], names=["piece", "counts"])

        for batch in batches:
            for p, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if p != piece:
                    if piece is not None:
                        yield row()
                    piece, total = p, np.zeros(PIECE, dtype=np.int64)
                total += np.frombuffer(zlib.decompress(raw), dtype=np.uint8)
        if piece is not None:
            yield row()

    fields = "piece int, counts binary"
    got = docs.select("text").mapInArrow(count, fields).repartition("piece").sortWithinPartitions("piece").mapInArrow(add, fields).collect()
    total = np.zeros(BUCKETS, dtype=np.uint32)
    for r in got:
        total[r.piece * PIECE : (r.piece + 1) * PIECE] = np.frombuffer(bytes(r.counts), dtype=np.uint32)
    return np.floor(np.log2(np.maximum(total / max(1.0, float(total.mean())), 1.0))).astype(np.uint8)


def required(n, percent: int):
    """Members that any partner shares with a set of n."""
    return -(-percent * n // 100)


def set_keys(row: np.ndarray, h: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """128 bits of digest of each row's set."""
    at = np.concatenate([[0], np.cumsum(n)])[:-1]
    out = []
    for salt in (0x1234567, 0x89ABCDEF01):
        mixed = K.mix(h + np.uint64(salt))
        sums = np.concatenate([[np.uint64(0)], np.cumsum(mixed, dtype=np.uint64)])
        out.append(K.signed(K.mix(sums[at + n] - sums[at] + n.astype(np.uint64))))
    return out[0], out[1]


def parity(row: np.ndarray, h: np.ndarray, n: np.ndarray) -> pa.Array:
    """Parity bits of each row's set, as bytes: a power of two of them that is no less than
    the set's size, from 256 to 8192.  Half as many are the halves XORed."""
    width = 1 << np.clip(np.ceil(np.log2(np.maximum(n, 1))).astype(np.int64), 8, 13)
    base = np.concatenate([[0], np.cumsum(width)])
    at = base[row] + ((h >> np.uint64(22)).astype(np.int64) & (width[row] - 1))
    odd = (np.bincount(at, minlength=base[-1]) & 1).astype(np.uint8)
    return pa.Array.from_buffers(pa.binary(), len(n), [None, pa.py_buffer((base // 8).astype(np.int32).tobytes()), pa.py_buffer(np.packbits(odd).tobytes())])


SET_FIELDS = "k1 bigint, k2 bigint, n bigint"


def describe(docs: DataFrame, levels: np.ndarray, width: int, percent: int) -> DataFrame:
    """doc_id, set key, size, parity bits and rarest shingles of each document."""
    held = docs.sparkSession.sparkContext.broadcast(levels)
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingles, levels = Shingler(width), held.value
        for batch in batches:
            for lo, hi, data, offsets in K.utf8_chunks(batch.column(1)):
                row, h = shingles(data, offsets)
                n = np.bincount(row, minlength=hi - lo)
                k1, k2 = set_keys(row, h, n)
                # row, level and as much of the hash as fits make one integer to sort by
                level = levels[(h & np.uint64(BUCKETS - 1)).astype(np.int64)].astype(np.uint64)
                ranked = np.sort((row.astype(np.uint64) << HASH_BITS) | (level << TOKEN_BITS) | (h >> (HASH_BITS - TOKEN_BITS)))
                at = np.cumsum(n) - n
                short = np.where(n > 0, n - required(n, percent) + 1, 0)
                pick = np.arange(short.sum()) - np.repeat(np.cumsum(short) - short, short) + np.repeat(at, short)
                lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(short)]).astype(np.int32)), pa.array(K.signed(ranked[pick] & HASH_MASK)))
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(lo, hi - lo), pa.array(k1), pa.array(k2), pa.array(n.astype(np.int64)), parity(row, h, n), lists],
                    names=["doc_id", "k1", "k2", "n", "bits", "rare"],
                )

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, {SET_FIELDS}, bits binary, rare array<bigint>")


# ---------------------------------------------------------------- pairs within lists

class Bits:
    """Parity bits of rows, at their own width and at half of it."""

    def __init__(self, column: pa.Array):
        self.width = np.diff(np.frombuffer(column.buffers()[1], dtype=np.int32)[column.offset : column.offset + len(column) + 1])
        raw = column.to_pylist()
        self.at: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        own = {int(w): np.flatnonzero(self.width == w) for w in np.unique(self.width)}
        full = {w: np.frombuffer(b"".join([raw[i] for i in rows]), dtype=np.uint64).reshape(len(rows), -1) for w, rows in own.items()}
        for w in own:
            place, parts = np.zeros(len(column), dtype=np.int64), [full[w]]
            place[own[w]] = np.arange(len(own[w]))
            if 2 * w in own:
                half = w // 8
                parts.append(full[2 * w][:, :half] ^ full[2 * w][:, half:])
                place[own[2 * w]] = len(own[w]) + np.arange(len(own[2 * w]))
            self.at[w] = place, np.concatenate(parts)

    def apart(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Bits in which rows i and j (of sizes within a factor of two) differ."""
        out, least = np.zeros(len(i), dtype=np.int64), np.minimum(self.width[i], self.width[j])
        for w in np.unique(least):
            place, rows = self.at[int(w)]
            some = np.flatnonzero(least == w)
            step = max(1, (1 << 24) // int(w))
            for lo in range(0, len(some), step):
                k = some[lo : lo + step]
                out[k] = np.bitwise_count(rows[place[i[k]]] ^ rows[place[j[k]]]).sum(1)
        return out


def later_pairs(sizes: np.ndarray, most: int = 1 << 20) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """All pairs i < j within consecutive groups of these sizes, some at a time."""
    total = int(sizes.sum())
    end = np.repeat(np.cumsum(sizes), sizes)
    count = end - np.arange(total) - 1
    done = np.concatenate([[0], np.cumsum(count)])
    lo = 0
    while lo < total:
        hi = max(lo + 1, int(np.searchsorted(done, done[lo] + most, side="right")) - 1)
        c = count[lo:hi]
        i = np.repeat(np.arange(lo, hi), c)
        yield i, np.arange(len(i)) - np.repeat(np.cumsum(c) - c, c) + i + 1
        lo = hi


def passing_pairs(table: pa.Table, percent: int, apart_only: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(sid, sid, bits apart) of the pairs within a list that may reach the threshold, each
    once; apart_only: of different components.  Where a cell holds two blocks of a long list,
    the rows of each have a side, and only pairs across count."""
    key, sid, n, pos, comp, side = (table.column(c).to_numpy() for c in ("cell", "sid", "n", "pos", "comp", "side"))
    after = n - pos  # members from the list's own on, in the order of lists
    bits = Bits(table.column("bits").combine_chunks())
    edge = np.flatnonzero(np.r_[True, key[1:] != key[:-1], True])
    out = []
    for i, j in later_pairs(np.diff(edge)):
        total = n[i] + n[j]
        share = -(-percent * total // (100 + percent))  # members that both must have
        # if this list is the first that both are in, they share nothing before it
        fine = (share <= np.minimum(after[i], after[j])) & ((side[i] == 0) | (side[i] != side[j]))
        if apart_only:
            fine &= comp[i] != comp[j]
        i, j, room = i[fine], j[fine], (total - 2 * share)[fine]
        apart = bits.apart(i, j)
        fine = apart <= room
        out.append((sid[i[fine]], sid[j[fine]], apart[fine]))
    a, b, d = (np.concatenate(x) for x in zip(*out, strict=True)) if out else (np.zeros(0, np.int64),) * 3
    return np.minimum(a, b), np.maximum(a, b), d


def tries(percent: int, mode: str):
    """A mapInArrow function over the lists, sorted by cell.  mode all: every passing pair of
    different components; nearest: of these, for each sid its nearest of the task; first: the
    nearest whatever the component."""

    def reduced(parts: list) -> tuple:
        a, b, d = (np.concatenate(x) for x in zip(*parts, strict=True))
        if mode == "all":
            order = np.lexsort((b, a))
            a, b, d = a[order], b[order], d[order]
            new = np.r_[True, (a[1:] != a[:-1]) | (b[1:] != b[:-1])] if len(a) else np.zeros(0, bool)
            return a[new], b[new], d[new]
        sid, other, d = np.concatenate([a, b]), np.concatenate([b, a]), np.concatenate([d, d])
        order = np.lexsort((other, d, sid))
        sid, other, d = sid[order], other[order], d[order]
        new = np.r_[True, sid[1:] != sid[:-1]] if len(sid) else np.zeros(0, bool)
        return np.minimum(sid, other)[new], np.maximum(sid, other)[new], d[new]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rest, found, size = None, [], 0
        for batch in batches:
            if not batch.num_rows:
                continue
            table = pa.Table.from_batches([batch])
            table = pa.concat_tables([rest, table]) if rest is not None else table
            key = table.column(0).to_numpy()
            cut = int(np.flatnonzero(key != key[-1])[-1]) + 1 if key[0] != key[-1] else 0
            if cut:
                found.append(passing_pairs(table.slice(0, cut), percent, mode != "first"))
                size += len(found[-1][0])
                if size > 1 << 20:
                    found = [reduced(found)]
                    if mode == "all":
                        yield pa.RecordBatch.from_arrays([pa.array(x) for x in found[0]], names=["a", "b", "apart"])
                        found = []
                    size = sum(len(x[0]) for x in found)
            rest = table.slice(cut)
        if rest is not None:
            found.append(passing_pairs(rest, percent, mode != "first"))
        if found:
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in reduced(found)], names=["a", "b", "apart"])

    return run


def candidate_pairs(lists: DataFrame, percent: int, mode: str) -> DataFrame:
    """lists: token, sid, pos, n, bits, comp, members (of the list)."""
    blocks = F.ceil(F.col("members") / BLOCK).cast("int")
    mine = F.pmod(F.xxhash64("sid"), blocks).cast("int")
    cells = F.transform(F.sequence(F.lit(0), blocks - 1), lambda j: F.struct(F.least(mine, j).alias("i"), F.greatest(mine, j).alias("j")))
    rows = lists.select("token", "sid", "pos", "n", "bits", "comp", mine.alias("mine"), F.explode(cells).alias("cell"))
    side = F.when(F.col("cell.i") == F.col("cell.j"), 0).when(F.col("mine") == F.col("cell.i"), 1).otherwise(2)
    rows = rows.select(F.xxhash64("token", "cell.i", "cell.j").alias("cell"), "sid", "pos", "n", "bits", "comp", side.alias("side"))
    found = rows.repartition("cell").sortWithinPartitions("cell", "sid").mapInArrow(tries(percent, mode), "a bigint, b bigint, apart bigint")
    if mode == "all":
        return found.select("a", "b").dropDuplicates()
    each = found.select(F.col("a").alias("sid"), F.struct("apart", "a", "b").alias("p")).unionAll(found.select(F.col("b").alias("sid"), F.struct("apart", "a", "b").alias("p")))
    return each.groupBy("sid").agg(F.min("p").alias("p")).select("p.a", "p.b").dropDuplicates()


# ---------------------------------------------------------------- verification

def divide_skip(query: np.ndarray, tokens: np.ndarray, owner: np.ndarray, least: int, weight: float = 0.01) -> tuple[np.ndarray, np.ndarray]:
    """Sets that share ``least`` members or more with the query, and how many they share.

    tokens, owner: the inverted lists of all sets, sorted by token and owner."""
    lo, hi = np.searchsorted(tokens, query), np.searchsorted(tokens, query, side="right")
    size = hi - lo
    some = np.flatnonzero(size)
    if not len(some) or least < 1:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    some = some[np.argsort(size[some], kind="stable")]
    longest = int(size[some[-1]])
    skip = min(int(least / (weight * np.log2(max(longest, 2)) + 1)), least - 1, len(some) - 1)
    short, long = some[: len(some) - skip], some[len(some) - skip :]
    at = np.arange(size[short].sum()) - np.repeat(np.cumsum(size[short]) - size[short], size[short]) + np.repeat(lo[short], size[short])
    found, count = np.unique(owner[at], return_counts=True)  # the merge of the short lists
    alive = count >= least - skip
    found, count = found[alive], count[alive]
    for left, i in zip(range(skip, 0, -1), long, strict=True):
        alive = count + left >= least
        found, count = found[alive], count[alive]
        if not len(found):
            break
        part = owner[lo[i] : hi[i]]
        place = np.minimum(np.searchsorted(part, found), len(part) - 1)
        count = count + (part[place] == found)
    alive = count >= least
    return found[alive], count[alive]


def verifier(percent: int):
    """A mapInArrow function over (a, part, b, members), the query's own row (b null) first:
    the candidates b that link to a."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, query, ids, sets = None, None, [], []

        def done() -> pa.RecordBatch:
            n = np.array([len(s) for s in sets], dtype=np.int64)
            tokens, owner = (np.concatenate(sets), np.repeat(np.arange(len(sets)), n)) if sets else (np.zeros(0, np.int64),) * 2
            order = np.lexsort((owner, tokens))
            total = n + len(query)
            need = -(-percent * total // (100 + percent))
            got, count = divide_skip(query, tokens[order], owner[order], int(need.min(initial=1 << 40)))
            link = 100 * count >= percent * (total[got] - count)
            b = np.array(ids, dtype=np.int64)[got[link]]
            return pa.RecordBatch.from_arrays([pa.array(np.full(len(b), key[0], np.int64)), pa.array(b)], names=["a", "b"])

        for batch in batches:
            members = batch.column("members")
            flat, at = members.flatten().to_numpy(), np.concatenate([[0], np.cumsum(members.value_lengths().to_numpy())])
            for i, (a, part, b) in enumerate(zip(*(batch.column(c).to_pylist() for c in ("a", "part", "b")), strict=True)):
                values = flat[at[i] : at[i + 1]]
                if (a, part) != key:
                    if key is not None:
                        yield done()
                    key, query, ids, sets = (a, part), values, [], []
                else:
                    ids.append(b)
                    sets.append(values)
        if key is not None:
            yield done()

    return run


def whole_sets(docs: DataFrame, sets: DataFrame, wanted: DataFrame, width: int) -> DataFrame:
    """sid and members (sorted) of the wanted sids, from the texts of their first documents."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingles = Shingler(width)
        for batch in batches:
            for _, hi, data, offsets in K.utf8_chunks(batch.column(1)):
                rows = len(offsets) - 1
                row, h = shingles(data, offsets)
                n = np.bincount(row, minlength=rows)
                k1, k2 = set_keys(row, h, n)
                lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(n)]).astype(np.int32)), pa.array(K.signed(h)))
                yield pa.RecordBatch.from_arrays([pa.array(k1), pa.array(k2), pa.array(n.astype(np.int64)), lists], names=["k1", "k2", "n", "members"])

    need = sets.join(wanted, "sid").select("sid", "k1", "k2", "n", F.col("rep").alias("r_id"))
    texts = docs.select("doc_id", "text").join(need.select("r_id").distinct(), F.col("doc_id").eqNullSafe(F.col("r_id")), "left_semi")
    found = texts.mapInArrow(run, f"{SET_FIELDS}, members array<bigint>")
    return found.join(need.select("sid", "k1", "k2", "n"), ["k1", "k2", "n"]).select("sid", "members").dropDuplicates(["sid"])


def verify(pairs: DataFrame, members: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) that link."""
    crowd = pairs.groupBy("a").agg(F.ceil(F.count(F.lit(1)) / VERIFY_BLOCK).cast("int").alias("parts"))
    rows = pairs.join(crowd, "a").select("a", F.pmod(F.xxhash64("b"), F.col("parts")).cast("int").alias("part"), "b")
    theirs = rows.join(members.withColumnRenamed("sid", "b"), "b").select("a", "part", "b", "members")
    own = crowd.select("a", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part")).join(members.withColumnRenamed("sid", "a"), "a")
    every = theirs.unionAll(own.select("a", "part", F.lit(None).cast("bigint").alias("b"), "members"))
    return every.repartition("a", "part").sortWithinPartitions("a", "part", "b").mapInArrow(verifier(percent), "a bigint, b bigint")


# ---------------------------------------------------------------- the join

def components(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id for every row of docs.

    A set has the distinct shingles of ``width`` lower-cased words; of a shorter text, all its
    words as one; of a null text or one without words, nothing, and it links with nothing.
    Two rows link when 100 * intersection >= percent * union.  component_id is the smallest
    doc_id of the component (rows without one don't count; null where no row has one).
    Repeated rows and ties are in one component; very long texts are read whole; an empty
    table gives no rows; further columns are ignored."""
    levels = sketch(small_batches(docs), width)
    described = stored(describe(docs, levels, width, percent), "described")
    sets = described.where("n > 0").groupBy("k1", "k2", "n").agg(F.min("doc_id").alias("rep"), F.first("bits").alias("bits"), F.first("rare").alias("rare"))
    # ids of 48 bits, as they share a number with the place in a list: 20 bits of partition,
    # 28 of row
    wide = F.monotonically_increasing_id()
    sets = stored(sets.withColumn("wide", wide).withColumn("sid", F.shiftleft(F.shiftright("wide", 33), 28).bitwiseOR(F.col("wide").bitwiseAND((1 << 28) - 1))).drop("wide"), "sets")

    rare = sets.select("sid", F.posexplode("rare").alias("pos", "token")).select("token", F.shiftleft("sid", 16).bitwiseOR(F.least("pos", F.lit(65535)).cast("bigint")).alias("entry"))
    entry = [F.shiftrightunsigned("entry", 16).alias("sid"), F.col("entry").bitwiseAND(65535).alias("pos")]
    shared = rare.groupBy("token").agg(F.count(F.lit(1)).alias("members")).where("members > 1")
    lists = rare.join(shared, "token").select("token", *entry, "members")
    lists = lists.join(sets.select("sid", "n", "bits"), "sid").withColumn("comp", F.col("sid"))
    first = stored(candidate_pairs(lists, percent, "first"), "pairs")

    near = stored(first.select(F.col("a").alias("sid")).unionAll(first.select(F.col("b").alias("sid"))).distinct(), "near")
    members = stored(whole_sets(docs, sets, near, width), "members")
    links = stored(verify(first, members, percent), "links")
    labels, tried = least_labels(links), first
    # only classes with a passing partner are left; their lists once more, with components
    lists = rare.select("token", *entry).join(near, "sid").select("token", "sid", "pos")
    lists = stored(lists.join(lists.groupBy("token").agg(F.count(F.lit(1)).alias("members")).where("members > 1"), "token"), "lists")
    mode, left = "nearest", NEAREST_ROUNDS
    while mode:
        named = lists.join(labels.select(F.col("v").alias("sid"), "label"), "sid", "left").withColumn("comp", F.coalesce("label", "sid")).drop("label")
        split = named.groupBy("token").agg((F.min("comp") < F.max("comp")).alias("split")).where("split").select("token")
        open_ = named.join(split, "token").join(sets.select("sid", "n", "bits"), "sid")
        pairs = stored(candidate_pairs(open_, percent, mode).join(tried, ["a", "b"], "left_anti"), "pairs")
        more = None if pairs.isEmpty() else stored(verify(pairs, members, percent), "links")
        tried = tried.unionAll(pairs)
        found = more is not None and not more.isEmpty()
        if found:
            links = links.unionAll(more)
            labels = least_labels(links)
        left -= 1
        mode = None if mode == "all" else "nearest" if found and left else "all"
    least = sets.join(labels.select(F.col("v").alias("sid"), "label"), "sid").select("k1", "k2", "n", "rep", "label")
    least = least.join(least.groupBy("label").agg(F.min("rep").alias("component")), "label").select("k1", "k2", "n", "component")
    own = sets.select("k1", "k2", "n", "rep").join(least, ["k1", "k2", "n"], "left").select("k1", "k2", "n", F.coalesce("component", "rep").alias("component"))
    return described.select("doc_id", "k1", "k2", "n").join(own, ["k1", "k2", "n"], "left").select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.col("component")).otherwise(F.col("doc_id")).alias("component_id"))
