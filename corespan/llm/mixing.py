"""Mixing sources to target weights by proportionate-fair scheduling, in DataFrame operations.

A source of weight w gets one slot in every window of 1/w: its block j (from 0) is released
at slot floor(j/w) and due before slot ceil((j+1)/w).  At each slot the released block with
the earliest deadline goes (ties: the source that sorts first).  As the weights sum to one,
no deadline is missed, so after any number of slots each source that has blocks left is less
than one block away from its target.

Weights are ratios of whole numbers, and releases and deadlines exact quotients of them, so
nothing drifts from the target however long the schedule.  It has no period either; it is cut
into stretches of slots that are scheduled side by side, twice:

* First each with its own blocks only.  That gives the blocks it can serve, and those it must
  hand on.
* Blocks handed on to a stretch may go in any of its slots, so they compete by deadline with
  those it serves, of which the last few alone can lose.  So what waits at the start of each
  stretch follows from a fold over stretches, a few blocks each.
* Then each once more, with what waits.

A row's place within its source comes from row numbers in small ranges of a hash and the
counts of the ranges before, so that no source, however hot, is sorted in one task.  All of
this is done on keys; whole rows only meet their places.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import IntegralType, MapType, VariantType

from .scratch import stored

#: Slots of a stretch, at least; stretches, at most (the fold over them is one task's); blocks
#: whose order is gathered at a time.
STRETCH, STRETCHES, GATHERED = 1 << 15, 10_000, 256
#: Rows that one task numbers together.
RANGE_ROWS = 1000
#: Places of equal rows that one row of places holds.
TURNS = 4096
#: Decimal places of weights that are no whole numbers.
PLACES = 18
RESULT = ("slot", "released", "due", "position")


def source_sizes(docs: DataFrame) -> DataFrame:
    return docs.groupBy("source").agg(F.count(F.lit(1)).alias("source_rows"))


def target_weights(sizes: DataFrame, power: float = 0.5) -> DataFrame:
    """source, weight: shares in proportion to a power of each source's rows, as whole numbers
    of 2**-32, so that they are the same wherever they are summed up."""
    n = F.col("source_rows").cast("double")
    share = F.sqrt(n) if power == 0.5 else F.pow(n, F.lit(power))
    return sizes.select("source", F.floor(share * float(1 << 32)).cast("bigint").alias("weight"))


def whole(weights: DataFrame) -> DataFrame:
    """source and q: weights as whole numbers in the same ratio.  Fractions count as the
    decimal numbers that they are written as, to 18 places."""
    weight = F.col("weight")
    if not isinstance(weights.schema["weight"].dataType, IntegralType):
        weight = weight.cast(f"decimal(38,{PLACES})") * F.lit(10**PLACES).cast("decimal(19,0)")
    return weights.select("source", weight.cast("decimal(38,0)").alias("q")).where("q > 0")


def listed(sizes: DataFrame, weights: DataFrame, block: int, stretch: int = STRETCH) -> DataFrame:
    """One row: s, the weighted sources in order (null first) with their number i, whole
    weight q, rows and blocks n (none for those without rows, whose slots stay free); the sum
    of weights and the slots of a stretch."""
    known = whole(weights).select(F.col("source").alias("w_source"), "q")
    have = known.join(sizes, F.col("source").eqNullSafe(F.col("w_source")), "left").select(F.struct(F.col("w_source").isNotNull().alias("named"), F.col("w_source").alias("source"), "q", F.coalesce("source_rows", F.lit(0)).cast("bigint").alias("rows")).alias("x"))
    return have.agg(F.sort_array(F.collect_list("x")).alias("x")).selectExpr(
        f"transform(x, (y, k) -> named_struct('i', k, 'q', y.q, 'rows', y.rows, 'n', (y.rows + {block - 1}) div {block}L, 'source', y.source)) AS s",
        "aggregate(x, cast(0 AS decimal(38,0)), (a, y) -> cast(a + y.q AS decimal(38,0))) AS total",
        f"greatest({stretch}L, aggregate(x, 0L, (a, y) -> a + y.rows) div {STRETCHES}L) AS slots",
    )

def release(j: str, q: str) -> str:
    return f"cast(cast({j} AS decimal(20,0)) * total div {q} AS bigint)"


def due(j: str, q: str) -> str:
    return f"cast((cast({j} + 1 AS decimal(20,0)) * total + {q} - 1) div {q} AS bigint)"


def released_by(t: str, y: str) -> str:
    """How many blocks of a source are released before slot t."""
    return f"least({y}.n, cast((cast({t} AS decimal(20,0)) * {y}.q + total - 1) div total AS bigint))"


def stretches(one: DataFrame, parts: int) -> DataFrame:
    """stretch: those of the schedule in which some block is released.  A source that has one
    in each of its stretches stands for its whole range; of others each block counts."""
    dense = f"aggregate(s, -1L, (a, y) -> if(y.n > 0 AND total <= y.q * slots, greatest(a, {release('y.n - 1', 'y.q')} div slots), a))"
    ranges = one.select(F.expr(dense).alias("last")).where("last >= 0").select(F.explode(F.expr("sequence(0L, last)")).alias("stretch"))
    rare = one.select("total", "slots", F.explode(F.expr("filter(s, y -> y.n > 0 AND total > y.q * slots)")).alias("y"))
    rare = rare.select("total", "slots", "y", F.explode(F.expr("sequence(0L, y.n - 1, 4096L)")).alias("j0")).repartition(parts, "y.i", "j0")
    rare = rare.select(F.explode(F.expr(f"transform(sequence(j0, least(j0 + 4095, y.n - 1)), j -> {release('j', 'y.q')} div slots)")).alias("stretch"))
    return ranges.unionAll(rare).repartition(parts, "stretch").dropDuplicates()


def served(late: str) -> str:
    """Earliest deadline first over a stretch, from blocks that wait (late): out, the blocks
    served and their slots, and rest, those handed on.  A step for each release, not for each
    slot: what waits is in order of deadlines, so the slots up to the next release take its
    head."""
    fill = "cast(least(cast(size(x.wait) AS bigint), {until} - x.clock) AS int)"
    gone = "transform(slice(x.wait, 1, {fill}), (w, k) -> named_struct('y', w, 'slot', x.clock + k))"
    left = "slice(x.wait, {fill} + 1, size(x.wait))"
    some, rest = fill.format(until="y.released"), fill.format(until="t1")
    none = "transform(slice(fresh, 1, 0), (w, k) -> named_struct('y', w, 'slot', t0 + k))"
    step = f"named_struct('clock', y.released, 'wait', sort_array(concat({left.format(fill=some)}, array(y))), 'out', concat(x.out, {gone.format(fill=some)}))"
    few = f"aggregate(slice(fresh, p, {GATHERED}), named_struct('clock', z.clock, 'wait', z.wait, 'out', {none}), (x, y) -> {step}, x -> named_struct('clock', x.clock, 'wait', x.wait, 'outs', concat(z.outs, array(x.out))))"
    last = f"named_struct('out', concat(flatten(x.outs), {gone.format(fill=rest)}), 'rest', {left.format(fill=rest)})"
    return f"aggregate(if(size(fresh) > 0, sequence(1, size(fresh), {GATHERED}), array()), named_struct('clock', t0, 'wait', sort_array({late}), 'outs', array({none})), (z, p) -> {few}, x -> {last})"


def schedule(one: DataFrame, block: int, parts: int) -> DataFrame:
    """i, j (a block of a source), slot, released, due and position (of its first row) of
    every block."""
    at = stretches(one, parts).join(F.broadcast(one)).selectExpr("stretch", "total", "slots", "stretch * slots AS t0", "(stretch + 1) * slots AS t1", "s")
    at = at.withColumn("s", F.expr(f"transform(s, y -> named_struct('i', y.i, 'q', y.q, 'rows', y.rows, 'n', y.n, 'open', {released_by('t0', 'y')}, 'next', {released_by('t1', 'y')}))"))
    # what waits goes on up to the next stretch with a release
    later = f"array_min(transform(filter(s, y -> y.next < y.n), y -> {release('y.next', 'y.q')}))"
    at = at.withColumn("t1", F.expr(f"coalesce({later} div slots * slots, {1 << 62}L)"))
    # by release: as the order of structs has the deadline first, the release goes in front
    new = f"named_struct('due', {due('j', 'y.q')}, 'i', y.i, 'j', j, 'released', {release('j', 'y.q')}, 'rows', least({block}L, y.rows - j * {block}L))"
    all_ = f"flatten(transform(filter(s, y -> y.open < y.next), y -> transform(sequence(y.open, y.next - 1), j -> {new})))"
    at = at.withColumn("fresh", F.expr(f"transform(sort_array(transform({all_}, y -> named_struct('r', y.released, 'y', y))), z -> z.y)"))

    alone = at.select("stretch", "t0", "t1", "s", F.expr(served("slice(fresh, 1, 0)")).alias("x"))
    alone = alone.selectExpr("stretch", "t1 - t0 AS room", "size(x.out) AS n", "slice(sort_array(transform(x.out, y -> y.y), false), 1, size(s)) AS tail", "x.rest AS rest")
    folded = alone.agg(F.sort_array(F.collect_list(F.struct("stretch", "room", "n", "tail", "rest"))).alias("a"))
    over = "cast(greatest(0L, y.n + size(x.late) - y.room) AS int)"
    step = f"named_struct('late', concat(y.rest, slice(sort_array(concat(y.tail, x.late), false), 1, {over})), 'all', concat(x.all, array(named_struct('stretch', y.stretch, 'late', x.late))))"
    start = "named_struct('late', slice(a[0].rest, 1, 0), 'all', transform(slice(a, 1, 0), y -> named_struct('stretch', y.stretch, 'late', y.rest)))"
    waiting = folded.where("size(a) > 0").select(F.explode_outer(F.expr(f"aggregate(a, {start}, (x, y) -> {step}, x -> x.all)")).alias("w")).select("w.stretch", "w.late")

    at = at.select("stretch", "t0", "t1", "s", "fresh").join(stored(waiting, "waiting"), "stretch")
    before = f"aggregate(s, 0L, (a, y) -> a + least(y.rows, y.open * {block}L)) - aggregate(late, 0L, (a, y) -> a + y.rows)"
    out = at.select("stretch", F.expr(before).alias("before"), F.expr(served("late")).alias("x"))
    out = out.select("stretch", "before", F.explode_outer("x.out").alias("o")).where("o is not null").select("stretch", "before", "o.y.*", "o.slot")
    sooner = F.sum("rows").over(Window.partitionBy("stretch").orderBy("slot").rowsBetween(Window.unboundedPreceding, -1))
    return out.select("i", "j", "slot", "released", "due", (F.col("before") + F.coalesce(sooner, F.lit(0))).alias("position"))


def named(docs: DataFrame) -> DataFrame:
    """row (all columns of docs) and its key: source, md5 of doc_id and a hash of the row.
    Rows of one key are as good as equal: each of them gets a place of its own, whichever."""
    hashed = [F.col(f"`{f.name}`") for f in docs.schema if not isinstance(f.dataType, MapType | VariantType)]
    code = F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary"))
    return docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.struct("source", code.alias("code"), F.xxhash64(*hashed).alias("hash")).alias("key"))


def numbered(keys: DataFrame, sizes: DataFrame, range_rows: int = RANGE_ROWS) -> DataFrame:
    """key and nth, the row's number in its source (from 0) in the order of keys."""
    at = F.conv(F.substring("key.code", 1, 8), 16, 10).cast("double") / float(1 << 32)
    all_ = F.broadcast(sizes.select(F.col("source").alias("r_source"), "source_rows"))
    # one key for source and range, so that rows dealt out for numbers meet the counts where they are
    part = F.struct("key.source", F.floor(at * F.ceil(F.col("source_rows") / range_rows)).cast("int").alias("range"))
    rows = keys.join(all_, F.col("key.source").eqNullSafe(F.col("r_source"))).select("key", part.alias("part"))
    counts = rows.groupBy("part").agg(F.count(F.lit(1)).alias("in_range"))
    before = F.coalesce(F.sum("in_range").over(Window.partitionBy("part.source").orderBy("part.range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    counts = counts.select(F.col("part").alias("b_part"), before.alias("before"))
    here = F.row_number().over(Window.partitionBy("part").orderBy("key.code", "key.hash"))
    rows = rows.withColumn("here", here).join(counts, F.col("part") == F.col("b_part"))
    return rows.select("key", (F.col("before") + F.col("here") - 1).alias("nth"))


def placed(docs: DataFrame, weights: DataFrame | None, block: int, stretch: int = STRETCH) -> DataFrame:
    """row (all columns of docs), slot, released, due and position.

    Places are worked out on keys alone; whole rows are dealt out once, to meet their places."""
    sizes = stored(source_sizes(docs), "sizes")  # a row a source
    rows = named(docs)
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    one = stored(listed(sizes, target_weights(sizes) if weights is None else weights, block, stretch), "sources")
    blocks = schedule(one, block, parts)
    known = one.select(F.explode("s").alias("y")).select("y.i", F.col("y.source").alias("k_source"))
    keys = numbered(rows.select("key"), sizes).join(F.broadcast(known), F.col("key.source").eqNullSafe(F.col("k_source")), "left").select("key", "nth", "i", F.floor(F.col("nth") / block).alias("j"))
    # a source without a weight comes after all that have one, and after those that sort before it
    all_ = sizes.join(F.broadcast(known), F.col("source").eqNullSafe(F.col("k_source")), "left").select("source", "source_rows", F.col("i").isNull().alias("last"))
    start = F.coalesce(F.sum("source_rows").over(Window.orderBy("last", F.col("source").asc_nulls_first()).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    last = all_.select(F.col("source").alias("l_source"), "last", start.alias("start")).where("last").select("l_source", "start")
    keys = keys.join(blocks, ["i", "j"], "left").join(F.broadcast(last), F.col("key.source").eqNullSafe(F.col("l_source")), "left")
    position = F.when(F.col("i").isNull(), F.col("start") + F.col("nth")).otherwise(F.col("position") + F.col("nth") % block)
    place = F.struct("nth", "slot", "released", "due", position.cast("bigint").alias("position"))
    # places of a key, so many to a row: as a rule there is one
    turn = F.floor((F.row_number().over(Window.partitionBy("key").orderBy("nth")) - 1) / TURNS)
    places = keys.select("key", "nth", place.alias("place")).withColumn("turn", turn).groupBy(F.col("key").alias("p_key"), "turn").agg(F.sort_array(F.collect_list("place")).alias("places"))
    rows = rows.withColumn("copy", F.row_number().over(Window.partitionBy("key").orderBy(F.lit(0))) - 1)
    meet = (F.col("key") == F.col("p_key")) & (F.abs(F.floor(F.col("copy") / TURNS) - F.col("turn")) < 1)
    return rows.join(places, meet).select("row", F.get("places", (F.col("copy") % TURNS).cast("int")).alias("x")).select("row", "x.slot", "x.released", "x.due", "x.position")


def mix(docs: DataFrame, weights: DataFrame | None = None, block: int = 1, stretch: int = STRETCH) -> DataFrame:
    """docs with slot, released, due and position: where each row goes in the mixture.

    docs: doc_id, source and any further columns.  weights: source, weight; without them the
    square root of each source's rows.  ``block`` consecutive rows of a source share a slot.
    ``stretch``: slots scheduled in one task; the result is the same for any.

    All rows stay.  ``position`` numbers them from 0 without gaps in the order of slots.  When
    a source runs out, its slots stay free, and the others go on in the ratio of their
    weights.  A null source is a source.  Sources without a weight above zero come after all
    others, one after the other, with no slot.  Null doc_ids and repeated rows are rows like
    any, as are empty and very long texts; an empty table gives no rows.  A column of docs
    that has one of the four names comes back as ``input_<name>``."""
    taken = {c.lower() for c in docs.columns}
    clash = [c for c in docs.columns if c.lower() in RESULT and f"input_{c}".lower() in taken]
    if clash:
        raise ValueError(f"columns {clash} and their input_ names are both taken")
    own = [F.col(f"row.`{c}`").alias(f"input_{c}" if c.lower() in RESULT else c) for c in docs.columns]
    return placed(docs, weights, block, stretch).select(*own, *RESULT)


def ordered(docs: DataFrame, weights: DataFrame | None = None) -> DataFrame:
    """All rows and columns of docs, whatever their names, in the order of the mixture: each
    file of a write holds consecutive positions, in order."""
    return placed(docs, weights, 1).orderBy("position").select(*[F.col(f"row.`{c}`") for c in docs.columns])


#: DuckDB: earliest deadline first, slot by slot, over the whole schedule.
ORACLE = """
WITH RECURSIVE c AS (SELECT source, count(*) AS n, floor(sqrt(count(*)::DOUBLE) * 4294967296)::HUGEINT AS q FROM documents GROUP BY source),
k AS MATERIALIZED (SELECT row_number() OVER (ORDER BY source NULLS FIRST) AS i, source, n, q, (SELECT sum(q) FROM c)::HUGEINT AS p FROM c),
lists AS MATERIALIZED (SELECT list(n::BIGINT ORDER BY i) AS n, list(q ORDER BY i) AS q, any_value(p) AS p, count(*) AS many, max(((n * p + q - 1) // q))::BIGINT AS slots FROM k),
sim(t, done, pick) AS (
  SELECT -1::BIGINT, list_transform(l.n, lambda x: 0::BIGINT), NULL::BIGINT FROM lists l
  UNION ALL
  SELECT t + 1, CASE WHEN m.key IS NULL THEN done ELSE list_transform(done, lambda d, j: d + (CASE WHEN j = m.key % 100000 THEN 1 ELSE 0 END)) END, (m.key % 100000)::BIGINT
  FROM (SELECT s.t, s.done, l.slots, list_min(list_filter(list_transform(range(1, l.many + 1), lambda i:
      CASE WHEN s.done[i] < l.n[i] AND (s.done[i] * l.p) // l.q[i] <= s.t + 1 THEN (((s.done[i] + 1) * l.p + l.q[i] - 1) // l.q[i]) * 100000 + i END), lambda x: x IS NOT NULL)) AS key
    FROM sim s, lists l WHERE s.t + 1 < l.slots) m),
turn AS (SELECT pick AS i, t AS slot, done[pick] - 1 AS j FROM sim WHERE pick IS NOT NULL),
d AS (SELECT doc_id, source, row_number() OVER (PARTITION BY source ORDER BY md5(coalesce(doc_id::VARCHAR, '')), doc_id) - 1 AS nth FROM documents)
SELECT d.doc_id, d.source, u.slot, ((d.nth * k.p) // k.q)::BIGINT AS released, (((d.nth + 1) * k.p + k.q - 1) // k.q)::BIGINT AS due, (row_number() OVER (ORDER BY u.slot) - 1)::BIGINT AS position
FROM d JOIN k ON d.source IS NOT DISTINCT FROM k.source JOIN turn u ON u.i = k.i AND u.j = d.nth
"""
