"""Uniform shuffle into shards of exact size, by a hypergeometric communication matrix.

Were all rows permuted uniformly and cut into shards, the rows that input partition p sends to shard s would follow a
multivariate hypergeometric law. That matrix is drawn first, from the partitions' row counts alone. Each partition
then permutes its rows and deals them out by its row of the matrix, the exchange takes place, and each shard permutes
what it received. The draws are inversions of the exact law from hashed seeds, so a task run again draws the same.
Everything is DataFrame and SQL.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import BROADCAST_BYTES, checkpointed, read_table, utf8

#: Rows that one task orders in the second permutation.
SLICE_ROWS = 1_000_000
#: Steps of a draw's walk between looks at whether it is over.
BLOCK_STEPS = 32
#: Children of a node in the tree of partitions.
FAN = 16


def _uniform(*parts: str) -> str:
    """SQL for a number in (0, 1) from the hash of its parts."""
    return f"((shiftrightunsigned(xxhash64({', '.join(parts)}), 11) + 0.5D) / 9007199254740992D)"


def _let(name: str, value: str, body: str) -> str:
    return f"element_at(transform(array({value}), {name} -> {body}), 1)"


def _deviance(x: str, mean: str) -> str:
    """SQL of x ln(x / mean) + mean - x, by a series where x is near its mean and the terms would cancel."""
    series = "0D"
    for k in range(20, 1, -1):
        series = f"({1.0 / (k * (k - 1))!r}D - d * {series})"
    near = _let("d", f"({x} - {mean}) / {mean}", f"if(abs(d) < 0.1, {mean} * d * d * {series}, {x} * ln({x} / {mean}) + {mean} - {x})")
    return near


def _factorial_rest(n: str) -> str:
    """SQL of ln n! less its leading Stirling terms, for n > 0."""
    small = f"ln(double(factorial(int(least({n}, 20D))))) - ({n} + 0.5D) * ln({n}) + {n} - 0.918938533204672742D"
    return f"if({n} < 16, {small}, (0.0833333333333333333D - (0.00277777777777777778D - (0.000793650793650793651D - 0.000595238095238095238D / ({n} * {n})) / ({n} * {n})) / ({n} * {n})) / {n})"


def _log_binomial(x: str, n: str, p: str) -> str:
    """SQL of the logarithm of a binomial probability, accurate for any size."""
    inner = (
        f"{_factorial_rest('b.n')} - {_factorial_rest('b.x')} - {_factorial_rest('(b.n - b.x)')} - {_deviance('b.x', '(b.n * b.p)')} "
        f"- {_deviance('(b.n - b.x)', '(b.n * (1 - b.p))')} + 0.5D * ln(b.n / (6.28318530717958648D * b.x * (b.n - b.x)))"
    )
    return _let("b", f"named_struct('x', {x}, 'n', {n}, 'p', {p})", f"if(b.x <= 0, b.n * ln(1 - b.p), if(b.x >= b.n, b.n * ln(b.p), {inner}))")


def hypergeometric_sql(population: str, good: str, draws: str, u: str) -> str:
    """SQL for a hypergeometric draw by inversion: from the mode, whose probability is known, outwards until ``u``.

    The mode's probability is a quotient of binomial ones, each in a form that keeps its precision for any size; those
    of its neighbours follow by ratios. About one standard deviation is walked, twelve and more at most.
    """
    # h: the urn as doubles; w: steps to either side.
    urn = f"named_struct('pop', double({population}), 'good', double({good}), 'draws', double({draws}), 'u', {u})"
    mode = "floor((h.draws + 1) * (h.good + 1) / (h.pop + 2))"
    spread = "int(12 * sqrt(h.draws * (h.good / h.pop) * (1 - h.good / h.pop)) + 40)"
    up = "greatest(0D, a.pu * (h.good - a.ku) * (h.draws - a.ku) / ((a.ku + 1) * greatest(1D, h.pop - h.good - h.draws + a.ku + 1)))"
    down = "greatest(0D, a.pd * a.kd * greatest(0D, h.pop - h.good - h.draws + a.kd) / (greatest(1D, h.good - a.kd + 1) * greatest(1D, h.draws - a.kd + 1)))"
    found = "if(a.left <= x.up, a.ku + 1, if(a.left <= x.up + x.down, a.kd - 1, double(null)))"
    moved = f"named_struct('pu', x.up, 'ku', a.ku + 1, 'pd', x.down, 'kd', a.kd - 1, 'left', a.left - x.up - x.down, 'found', {found})"
    one = f"(a, i) -> if(a.found is not null, a, {_let('x', f"named_struct('up', {up}, 'down', {down})", moved)})"
    start = "named_struct('pu', 1D, 'ku', h.m, 'pd', 1D, 'kd', h.m, 'left', h.u / h.top - 1, 'found', if(h.u <= h.top, h.m, double(null)))"
    # Blocks of steps, skipped once done: a fold cannot stop early.
    seek = (
        f"aggregate(sequence(1, int(ceil(h.w / {BLOCK_STEPS}))), {start}, "
        f"(o, c) -> if(o.found is not null, o, aggregate(sequence(1, {BLOCK_STEPS}), o, {one})), o -> bigint(coalesce(o.found, h.m)))"
    )
    at_mode = f"least(h.draws, h.good, greatest(0D, h.draws + h.good - h.pop, {mode}))"
    share = "h.draws / h.pop"
    top = f"exp({_log_binomial('h.m', 'h.good', share)} + {_log_binomial('h.draws - h.m', 'h.pop - h.good', share)} - {_log_binomial('h.draws', 'h.pop', share)})"
    fields = "'pop', h.pop, 'good', h.good, 'draws', h.draws, 'u', h.u"
    with_top = _let("h", f"named_struct({fields}, 'm', h.m, 'w', {spread}, 'top', {top})", seek)
    with_mode = _let("h", f"named_struct({fields}, 'm', {at_mode})", with_top)
    draw = _let("h", urn, with_mode)
    return f"if(({good}) = 0 or ({draws}) = 0, 0L, if(({good}) >= ({population}), bigint({draws}), if(({draws}) >= ({population}), bigint({good}), {draw})))"


def _deal_sql(sizes: str, capacities: str, seed: str) -> str:
    """SQL: deal groups of the given sizes, one after another, into shards; an array of counts for each group.

    ``sizes``: array of (id, n). For each group the shards are drawn in turn from what is left of capacities.
    """
    one = hypergeometric_sql("b.pool", "element_at(s.left, j)", "b.todo", _uniform(seed, "g.id", "j"))
    row = (
        "aggregate(sequence(1, size(s.left)), named_struct('pool', aggregate(s.left, 0L, (x, y) -> x + y), 'todo', g.n, 'out', cast(array() as array<bigint>)), "
        f"(b, j) -> {_let('k', one, "named_struct('pool', b.pool - element_at(s.left, j), 'todo', b.todo - k, 'out', concat(b.out, array(k)))")}, b -> b.out)"
    )
    return (
        f"aggregate({sizes}, named_struct('left', {capacities}, 'rows', cast(array() as array<struct<id: bigint, counts: array<bigint>>>)), "
        f"(s, g) -> {_let('r', row, "named_struct('left', zip_with(s.left, r, (x, y) -> x - y), 'rows', concat(s.rows, array(named_struct('id', g.id, 'counts', r))))")}, s -> s.rows)"
    )


def communication_matrix(counts: DataFrame, shards: int, seed: int = 0) -> DataFrame:
    """``counts(part, n)`` to ``(part, counts)``: how many rows each partition sends to each shard.

    Row sums are the partitions' rows, column sums the shards' exact sizes (larger ones first). Partitions form a tree
    of ``FAN`` children a node; each node deals its shards' rows among its children in a row of its own, level by
    level, so that no task holds more than one node at a time.
    """
    about = counts.agg(F.count("*").alias("p"), F.sum("n").alias("n")).first()
    n, spark = about.n or 0, counts.sparkSession
    # One row for each partition, numbered in one task: as many as the job has tasks.
    order = F.row_number().over(Window.orderBy("part")) - 1
    leaves = checkpointed(counts.select("part", F.col("n").cast("long").alias("n"), order.cast("long").alias("id")))
    levels = 1
    while FAN**levels < about.p:
        levels += 1
    caps = "array(" + ", ".join(f"{n // shards + (s < n % shards)}L" for s in range(shards)) + ")"
    dealt = spark.range(1).select("id", F.expr(caps).alias("counts"))
    for level in reversed(range(levels)):
        children = leaves.groupBy(F.expr(f"id div {FAN**level}L").alias("id")).agg(F.sum("n").alias("n"))
        nodes = children.groupBy(F.expr(f"id div {FAN}L").alias("node")).agg(F.array_sort(F.collect_list(F.struct("id", "n"))).alias("sizes"))
        work = nodes.join(dealt.select(F.col("id").alias("node"), F.col("counts").alias("caps")), "node")
        tasks = max(1, min(4096, -(-about.p // FAN ** (level + 1))))
        deal = F.explode(F.expr(_deal_sql("sizes", "caps", f"{seed}L, {level}")))
        dealt = checkpointed(work.repartition(tasks, "node").select(deal.alias("d")).select("d.id", "d.counts"))
    return leaves.join(dealt, "id").select("part", "counts")


def shuffle_into_shards(df: DataFrame, shards: int, seed: int = 0) -> DataFrame:
    """``df`` with ``shard`` (0-based) and ``slot`` (gapless from 0 within a shard), a uniform random permutation.

    Shard sizes differ by one row at most. All rows count, nulls and repeated ones included; an empty table stays
    empty. Input columns named ``shard`` or ``slot`` are replaced. The tagged rows are checkpointed, since partitions
    must not change between counting and dealing.
    """
    rows = df.drop("shard", "slot").select(F.struct("*").alias("_row"), F.rand(seed).alias("_r")).sortWithinPartitions("_r")
    rows = rows.select("_row", F.monotonically_increasing_id().alias("_at"))
    rows = checkpointed(rows.select("_row", F.shiftright("_at", 33).alias("part"), F.col("_at").bitwiseAND((1 << 33) - 1).alias("_pos")))
    counts = checkpointed(rows.groupBy("part").agg(F.count("*").alias("n")))
    matrix = checkpointed(communication_matrix(counts, shards, seed))
    bounds = matrix.select("part", F.expr("aggregate(counts, cast(array() as array<bigint>), (a, c) -> concat(a, array(coalesce(try_element_at(a, -1), 0L) + c)))").alias("ends"))
    about = counts.agg(F.count("*").alias("p"), F.sum("n").alias("n")).first()
    if about.p * shards * 8 <= BROADCAST_BYTES:
        bounds = F.broadcast(bounds)
    sent = rows.join(bounds, "part").select("_row", "part", "_pos", F.expr("size(filter(ends, e -> e <= _pos))").cast("int").alias("shard"))

    # The second permutation sorts each shard by a fresh hash. Slices of the hash range keep tasks small and even.
    slices = max(64, -(-(about.n or 0) // (shards * SLICE_ROWS)))
    key = F.xxhash64(F.lit(seed), F.lit("slot"), "part", "_pos")
    keyed = sent.withColumn("_key", key).withColumn("_slice", F.expr(f"int(floor((double(shiftright(_key, 11)) + 4503599627370496D) / 9007199254740992D * {slices}))"))
    held = keyed.groupBy("shard", "_slice").agg(F.count("*").alias("n"))
    before = held.select("shard", "_slice", F.expr("sum(n) over (partition by shard order by _slice rows between unbounded preceding and 1 preceding)").alias("before"))
    before = checkpointed(before)
    if shards * slices * 24 <= BROADCAST_BYTES:
        before = F.broadcast(before)
    rank = F.expr("row_number() over (partition by shard, _slice order by _key, part, _pos) - 1")
    ranked = keyed.select("*", rank.alias("_rank")).join(before, ["shard", "_slice"])
    return ranked.select("_row.*", "shard", (F.coalesce("before", F.lit(0)) + F.col("_rank")).cast("long").alias("slot"))


def text_size(column: str = "text") -> Column:
    """UTF-8 bytes of a text plus 8; a null text has none."""
    return (F.coalesce(F.octet_length(utf8(column)), F.lit(0)) + 8).cast("long")


def op1_hypergeometric_shards(spark, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    rows = docs.select("doc_id", text_size().alias("size"), F.crc32(F.coalesce(utf8("text"), F.lit(b""))).alias("text_crc32"))
    dealt = shuffle_into_shards(rows, 24, seed=20)
    return dealt.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
