"""Snapshots and capped block counters: closed form on a stored stream, and incremental state.

Without decrements a counter's state is a function of the stream alone: the 1 of rank r is sampled iff
r mod gamma = 0, a sampled block stays while it reaches into the window, the carry is the number of 1s modulo
gamma, and the counter has overflowed iff more blocks than its cap lie in the window.  So the same answer comes
from one batch plan (``closed_form``) and from any cutting into minibatches (``advance``).
"""

from __future__ import annotations

from math import ceil
from fractions import Fraction

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import snapshots
from ..plans import ordinal

STATE = "gamma long, cap long, n long, t long, cov_start long, q array<long>, carry long, last_pos long"


def block_length(lam) -> int:
    """Length of a block for error ``lam``: half of it, at least one (then the counter is exact)."""
    return max(1, int(Fraction(lam) / 2))


def capacity(sigma, lam, gamma: int) -> int:
    """Most blocks to keep such that an overflow proves at least sigma * lam ones."""
    return ceil(Fraction(sigma) * Fraction(lam) / gamma) + 1


# ---- one snapshot -----------------------------------------------------------------------------------


def _near(ones: DataFrame, first: int, t: int, by: list[str] | None = None) -> tuple[DataFrame, DataFrame]:
    """Ranks of the 1s at positions ``first``..``t`` among all 1s of their group, and ``(by, before, total)``.

    Only those 1s are shuffled and sorted; the ones before are counted.
    """
    by = by or []
    upto = ones.where(F.col("pos") <= t)
    counts = upto.groupBy(*by).agg(F.count_if(F.col("pos") < first).alias("before"), F.count(F.lit(1)).alias("total"))
    ranked = ordinal.rank(upto.where(F.col("pos") >= first).select(*by, "pos"), by)
    if by:
        met = ranked.alias("r").join(counts.select(*by, "before").alias("c"), [F.col("r." + k).eqNullSafe(F.col("c." + k)) for k in by])
    else:
        met = ranked.alias("r").crossJoin(F.broadcast(counts.select("before").alias("c")))
    return met.select(*[F.col("r." + k).alias(k) for k in [*by, "pos"]], (F.col("c.before") + F.col("r.rank")).alias("rank")), counts


def definitional(ones: DataFrame, gamma: int, n: int, t: int) -> DataFrame:
    """The snapshot with its rest cut to the window: ``(q, rest, value, m)``."""
    first = t - n + 1
    ranked, counts = _near(ones, first - gamma + 1, t)
    block, rank = snapshots.block_of(F.col("pos"), gamma), F.col("rank")
    marked = ranked.crossJoin(F.broadcast(counts.select((F.col("total") - F.col("total") % gamma).alias("last"))))
    held = F.sort_array(F.collect_list(F.when((rank % gamma == 0) & (block * gamma >= first), block)))
    inside = F.col("pos") >= first
    out = marked.agg(held.alias("q"), F.count_if(inside & (rank > F.col("last"))).alias("rest"), F.count_if(inside).alias("m"))
    return out.select("q", "rest", (gamma * F.size("q") + F.col("rest")).alias("value"), "m")


def carry_form(ones: DataFrame, gamma: int, n: int, t: int) -> DataFrame:
    """The snapshot with its phase: ``(q, carry, value)``."""
    first = t - n + 1
    ranked, counts = _near(ones, first - gamma + 1, t)
    block = snapshots.block_of(F.col("pos"), gamma)
    kept = (F.col("rank") % gamma == 0) & (block * gamma >= first)
    out = ranked.agg(F.sort_array(F.collect_list(F.when(kept, block))).alias("q")).crossJoin(F.broadcast(counts.select((F.col("total") % gamma).alias("carry"))))
    return out.select("q", "carry", (gamma * F.size("q") + F.col("carry")).alias("value"))


# ---- many counters at once, in closed form ----------------------------------------------------------


def closed_form(ones: DataFrame, levels: DataFrame, n: int, t: int | list[int], by: list[str] | None = None) -> DataFrame:
    """Value and overflow of every level (columns level, gamma, cap) for each group ``by``.

    Only 1s whose block can reach into the window are ranked and go on to the levels, and of these only the
    sampled ones become rows; the ones before are counted.  With a list of times, all are answered in the same pass
    and ``t`` is a column.
    """
    by = by or []
    ends = [t] if isinstance(t, int) else sorted(set(t))
    plan = [r for r in levels.collect()]  # a ladder: logarithmically many rows
    widest = max(r["gamma"] for r in plan)
    ranked, totals = _near(ones, ends[0] - n - widest + 1, ends[-1], by)
    cells = [(r, e) for e in ends for r in plan]
    table = F.array(*[F.struct(F.lit(e).cast("long").alias("t"), F.lit(r["level"]).alias("level"), F.lit(r["gamma"]).cast("long").alias("gamma"), F.lit(r["cap"]).cast("long").alias("cap")) for r, e in cells])
    sampled = F.filter(table, lambda x: (F.col("pos") <= x["t"]) & (F.col("rank") % x["gamma"] == 0) & (snapshots.block_of(F.col("pos"), x["gamma"]) * x["gamma"] >= x["t"] - n + 1))
    blocks = ranked.select(*by, F.explode(sampled).alias("x")).groupBy(*by, F.col("x.t").alias("t"), F.col("x.level").alias("level")).agg(F.count(F.lit(1)).alias("blocks"))
    if len(ends) > 1:
        counted = F.array(*[F.struct(F.lit(e).cast("long").alias("t"), F.count_if(F.col("pos") <= e).alias("total")) for e in ends])
        totals = ones.where(F.col("pos") <= ends[-1]).groupBy(*by).agg(counted.alias("_all")).select(*by, F.inline("_all")).where("total > 0")
    else:
        totals = totals.where("total > 0").select(*by, F.lit(ends[0]).cast("long").alias("t"), "total")
    grid = totals.select(*by, "t", "total", F.explode(F.filter(table, lambda x: x["t"] == F.col("t"))).alias("x")).select(*by, "t", "total", "x.level", "x.gamma", "x.cap")
    met = grid.alias("g").join(blocks.alias("b"), [F.col("g." + c).eqNullSafe(F.col("b." + c)) for c in [*by, "t", "level"]], "left")
    size = F.coalesce(F.col("b.blocks"), F.lit(0))
    named = [*by, *([] if isinstance(t, int) else ["t"]), "level", "gamma", "cap"]
    out = met.select(*[F.col("g." + c) for c in named], size.alias("blocks"), (F.col("total") % F.col("gamma")).alias("carry"))
    return out.select(*named, "blocks", "carry", (F.col("gamma") * F.col("blocks") + F.col("carry")).alias("value"), (F.col("blocks") > F.col("cap")).alias("overflowed"))


# ---- incremental state ------------------------------------------------------------------------------


def new_state(keys: DataFrame, n: int, t: int) -> DataFrame:
    """Empty counters for the rows of ``keys`` (key columns, gamma, cap); cap null: unbounded."""
    none = F.array().cast("array<long>")
    names = [c for c in keys.columns if c not in ("gamma", "cap")]
    return keys.select(*names, F.col("gamma").cast("long").alias("gamma"), F.col("cap").cast("long").alias("cap"), F.lit(n).cast("long").alias("n"), F.lit(t).cast("long").alias("t"), F.lit(1).cast("long").alias("cov_start"), none.alias("q"), F.lit(0).cast("long").alias("carry"), F.lit(0).cast("long").alias("last_pos"))


def sampled_ones(state: DataFrame, ranked: DataFrame, keys: list[str], stream: list[str]) -> DataFrame:
    """``(keys, block)`` of the sampled 1s of a minibatch, one row for each counter that samples it.

    A counter with key columns beyond its stream's is one level of a ladder.  A ladder's levels are few; they are
    carried as an array, of which each 1 keeps those that sample it, so that nothing is made that a filter drops.
    Of a capped counter only the newest cap + 1 can matter, and each task keeps no more of its own.
    """
    hit = lambda carry, gamma: (carry + F.col("rank")) % gamma == 0
    if keys == stream:
        met = ranked.alias("r").join(state.select(*keys, "gamma", "carry").alias("s"), [F.col(f"r.{c}").eqNullSafe(F.col(f"s.{c}")) for c in keys])
        met = met.select(*[F.col("s." + c).alias(c) for c in keys], "r.pos", "r.rank", "s.gamma", "s.carry").where(hit(F.col("carry"), F.col("gamma")))
        return met.select(*keys, snapshots.block_of(F.col("pos"), F.col("gamma")).alias("block"))
    inner = [c for c in keys if c not in stream]
    level = F.struct(*inner, "gamma", "carry")
    if stream:
        own = state.groupBy(*stream).agg(F.collect_list(level).alias("_levels"))
        met = ranked.alias("r").join(F.broadcast(own).alias("s"), [F.col(f"r.{c}").eqNullSafe(F.col(f"s.{c}")) for c in stream]).select("r.*", "s._levels")
    else:
        rows = state.select(*inner, "gamma", "carry", "cap").collect()  # the levels of one ladder
        kinds = {c: state.schema[c].dataType for c in [*inner, "gamma", "carry"]}
        met = ranked.withColumn("_levels", F.array(*[F.struct(*[F.lit(r[c]).cast(k).alias(c) for c, k in kinds.items()]) for r in rows]))
    kept = met.select(*stream, "pos", F.explode(F.filter("_levels", lambda x: hit(x["carry"], x["gamma"]))).alias("x"))
    fresh = kept.select(*stream, "pos", "x.*").select(*keys, "pos", snapshots.block_of(F.col("pos"), F.col("gamma")).alias("block"))
    caps = [r["cap"] for r in (state.select("cap").distinct().collect() if stream else rows)]
    if not caps or None in caps:
        return fresh.select(*keys, "block")
    newest = Window.partitionBy(*keys).orderBy(F.desc("pos"))
    return fresh.withColumn("_r", F.row_number().over(newest)).where(F.col("_r") <= max(caps) + 1).select(*keys, "block")


def advance(state: DataFrame, ranked: DataFrame, counts: DataFrame, keys: list[str], stream: list[str], mu: int) -> DataFrame:
    """All counters after a minibatch of ``mu`` positions.

    ``ranked``: (stream columns, pos, rank within the batch) of the 1s; ``counts``: (stream columns, ones, last).
    ``stream`` names the key columns that a 1 belongs to; a counter may have more (its level), and then meets
    the 1s of its stream.  Only sampled 1s are grouped.
    """
    sampled = sampled_ones(state, ranked, keys, stream)
    fresh = sampled.groupBy(*keys).agg(F.sort_array(F.collect_list("block")).alias("fresh"))
    if stream:
        with_counts = state.alias("s").join(counts.alias("c"), [F.col(f"s.{c}").eqNullSafe(F.col(f"c.{c}")) for c in stream], "left")
        with_counts = with_counts.select("s.*", F.coalesce(F.col("c.ones"), F.lit(0)).alias("ones"), F.col("c.last").alias("last"))
    else:
        row = counts.first()
        with_counts = state.withColumns({"ones": F.lit(row["ones"] if row else 0).cast("long"), "last": F.lit(row["last"] if row else None).cast("long")})
    both = with_counts.alias("s").join(fresh.alias("f"), [F.col(f"s.{c}").eqNullSafe(F.col(f"f.{c}")) for c in keys], "left")
    now = F.col("s.t") + mu
    q = F.concat("s.q", F.coalesce(F.col("f.fresh"), F.array().cast("array<long>")))
    first = F.greatest(F.col("s.cov_start"), now - F.col("s.n") + 1)
    grown = both.select(*[F.col("s." + c).alias(c) for c in [*keys, "gamma", "cap", "n"]], now.alias("t"), F.col("s.cov_start").alias("cov_start"), snapshots.in_window(q, F.col("s.gamma"), first).alias("q"), ((F.col("s.carry") + F.col("s.ones")) % F.col("s.gamma")).alias("carry"), F.coalesce(F.col("s.last"), F.col("s.last_pos")).alias("last_pos"))
    return trim(grown)


def trim(state: DataFrame) -> DataFrame:
    """Keep the newest ``cap`` blocks; what older ones covered is no longer covered."""
    over = F.col("cap").isNotNull() & (F.size("q") > F.col("cap"))
    dropped = F.get("q", (F.size("q") - F.col("cap") - 1).cast("int"))
    cover = F.when(over, F.greatest(F.col("cov_start"), dropped * F.col("gamma") + 1)).otherwise(F.col("cov_start"))
    kept = F.when(over, F.slice("q", F.size("q") - F.col("cap").cast("int") + 1, F.col("cap").cast("int"))).otherwise(F.col("q"))
    return state.withColumns({"cov_start": cover, "q": kept})


def query(state: DataFrame) -> DataFrame:
    """``status`` and ``value`` (null when overflowed) of each counter, with ``as_of_pos``."""
    over = snapshots.overflowed(F.col("cov_start"), F.col("t"), F.col("n"))
    shown = F.when(~over, snapshots.value(F.col("q"), F.col("carry"), F.col("gamma")))
    return state.withColumns({"status": F.when(over, "OVERFLOWED").otherwise("OK"), "value": shown, "as_of_pos": F.col("t")})


def decrement(state: DataFrame, r: Column) -> DataFrame:
    """Every counter lowered by ``r``, which must not exceed its value."""
    q, carry = snapshots.decrement(F.col("q"), F.col("carry"), F.col("gamma"), r)
    fits = r <= snapshots.value(F.col("q"), F.col("carry"), F.col("gamma"))
    checked = F.when(fits, carry).otherwise(F.raise_error(F.lit("decrement exceeds the value")).cast("long"))
    return state.withColumns({"q": q, "carry": checked.cast("long")})


def batch_ones(batch: DataFrame, stream: list[str]) -> tuple[DataFrame, DataFrame]:
    """Ranks within the batch, and counts, of the 1s (rows with stream columns and pos)."""
    counts = batch.groupBy(*stream).agg(F.count(F.lit(1)).alias("ones"), F.max("pos").alias("last"))
    return ordinal.rank(batch.select(*stream, "pos"), stream), counts


def words(state: DataFrame) -> DataFrame:
    """Words of state: blocks and seven fixed fields a counter."""
    return state.agg(F.coalesce(F.sum(F.size("q") + 7), F.lit(0)).alias("words"))
