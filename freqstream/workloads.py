"""Registered queries: every method, variant, baseline and measure on the given tables."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import sql as sql_functions
from .operators import baselines, count_min, counters, frequencies, ladder, measures, segments
from .plans import asof, ordinal
from .session import materialize, scratch_dir, table
from .sources import files, streams
from .streaming import keyed, minibatches

TOKEN_EPS, TOKEN_PHI = 0.002, 0.01
SLIDE_EPS, HITTER_EPS, HITTER_PHI = 0.02, 0.01, 0.02
SKETCH = (0.01, 0.01)
_QUERIES: dict = {}


def query(f):
    _QUERIES[f.__name__] = f
    return f


def queries() -> dict:
    return dict(_QUERIES)


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hh_tokens(spark, sf_dir)


def _items(stream: DataFrame, item) -> DataFrame:
    return stream.select("pos", (F.col(item) if isinstance(item, str) else item).alias("item"))


def _joined(column: str):
    """An array as text, so that two engines hash it alike."""
    return F.array_join(F.transform(column, lambda x: x.cast("string")), ",")


# ---- primitives -------------------------------------------------------------------------------------


@query
def hist_event_type(spark, sf):
    return segments.histogram(table(spark, sf, "events"), "event_type")


@query
def hist_tokens(spark, sf):
    return segments.histogram(streams.tokens(spark, sf))


@query
def hist_bucketed_user(spark, sf):
    return segments.histogram_bucketed(table(spark, sf, "events"), "user_id", 256).select("item", "freq")


@query
def hist_bucket_report(spark, sf):
    return segments.bucket_report(segments.histogram_bucketed(table(spark, sf, "events"), "user_id", 256))


@query
def dense_positions_lineitem(spark, sf):
    return streams.lineitem(spark, sf).select("l_orderkey", "l_partkey", "l_linenumber", "pos")


@query
def minibatch_sizes(spark, sf):
    return ordinal.minibatches(streams.events(spark, sf), 700).groupBy("batch_id").agg(F.count(F.lit(1)).alias("n"), F.max("pos").alias("last_pos"))


@query
def window_last_n(spark, sf):
    ev = streams.events(spark, sf)
    return ordinal.last_n(ev, 2000, ordinal.length(ev)).select("event_id", "pos")


@query
def int_sort_parts(spark, sf):
    return ordinal.int_sort(table(spark, sf, "part").select("p_partkey", "p_size"), "p_partkey")


@query
def compact_error_bits(spark, sf):
    cut = ordinal.minibatches(streams.events(spark, sf), 1000)
    return segments.compact(cut, streams.error_bit(), ["batch_id"], "array").select("batch_id", "len", _joined("ones").alias("ones"))


@query
def expand_error_bits(spark, sf):
    cut = ordinal.minibatches(streams.events(spark, sf), 1000)
    arrays = segments.compact(cut, streams.error_bit(), ["batch_id"], "array")
    return segments.expand(arrays, F.col("batch_id") * 1000 + 1).select("pos", "bit")


@query
def norm0_error_bits(spark, sf):
    return segments.norm0(ordinal.minibatches(streams.events(spark, sf), 1000), streams.error_bit(), ["batch_id"])


@query
def bit_planes_quantity(spark, sf):
    planes = segments.bit_planes(streams.lineitem(spark, sf).select("pos", "l_quantity"), "l_quantity", 50)
    return planes.groupBy("plane").agg(F.count(F.lit(1)).alias("ones"), F.max("pos").alias("last_pos"))


@query
def kth_largest_user(spark, sf):
    return ordinal.kth_largest(segments.histogram(table(spark, sf, "events"), "user_id"), "freq", 25)


@query
def kth_largest_user_sorted(spark, sf):
    return ordinal.kth_largest_by_sort(segments.histogram(table(spark, sf, "events"), "user_id"), "freq", 25)


@query
def item_segments_type(spark, sf):
    return segments.by_item(_items(streams.events(spark, sf), "event_type")).select("item", F.size("ones").cast("long").alias("n"), F.element_at("ones", 1).alias("first_pos"), F.element_at("ones", -1).alias("last_pos"))


# ---- snapshots and counters -------------------------------------------------------------------------


def _error_ones(spark, sf):
    ev = streams.events(spark, sf)
    return segments.compact(ev, streams.error_bit()), ordinal.length(ev)


@query
def snapshot_error_g8(spark, sf):
    ones, t = _error_ones(spark, sf)
    return counters.definitional(ones, 8, 2000, t).select(_joined("q").alias("q"), F.col("rest").cast("long").alias("rest"), F.col("value").cast("long").alias("value"), "m")


@query
def snapshot_carry_error_g8(spark, sf):
    ones, t = _error_ones(spark, sf)
    return counters.carry_form(ones, 8, 2000, t).select(_joined("q").alias("q"), F.col("carry").cast("long").alias("carry"), F.col("value").cast("long").alias("value"))


def _advanced(spark, sf, gamma: int, n: int, mu_parts: int = 4):
    ones, t = _error_ones(spark, sf)
    state = counters.new_state(spark.createDataFrame([(0, gamma, None)], "level int, gamma long, cap long"), n, 0)
    mu = -(-t // mu_parts)
    for start in range(0, t, max(1, mu)):
        stop = min(t, start + mu)
        ranked, counted = counters.batch_ones(ones.where(F.col("pos").between(start + 1, stop)), [])
        state, _ = materialize(counters.advance(state, ranked, counted, ["level"], [], stop - start), "counter")
    return state


@query
def snapshot_shrink(spark, sf):
    from .functions import snapshots

    state = _advanced(spark, sf, 8, 2000)
    q = snapshots.shrink(F.col("q"), F.col("gamma"), F.col("t"), F.col("n"), 500)
    return state.select(_joined(q).alias("q"), "carry", snapshots.value(q, F.col("carry"), F.col("gamma")).alias("value"))


@query
def counter_advance(spark, sf):
    state = counters.query(_advanced(spark, sf, 8, 2000))
    return state.select(_joined("q").alias("q"), "carry", "value", "status", "as_of_pos", "last_pos")


@query
def counter_decrement(spark, sf):
    state = counters.query(counters.decrement(_advanced(spark, sf, 8, 2000), F.lit(37).cast("long")))
    return state.select("value")


def _returned_values(spark, sf):
    li = streams.lineitem(spark, sf)
    t = ordinal.length(li)
    ones = segments.compact(li, F.col("l_returnflag") == "R")
    return counters.closed_form(ones, ladder.level_table(spark, 0.1, 20000), 20000, t), li, t


@query
def counter_value_levels(spark, sf):
    return _returned_values(spark, sf)[0].select("level", "gamma", "blocks", "carry", "value")


@query
def counter_overflow_flags(spark, sf):
    return _returned_values(spark, sf)[0].select("level", "cap", "overflowed")


@query
def counter_bound_levels(spark, sf):
    values, li, t = _returned_values(spark, sf)
    m = baselines.exact_count(li, F.col("l_returnflag") == "R", 20000, t).withColumnRenamed("ones", "m")
    return measures.counter_bound(values, m, 0.1, 20000)


@query
def snapshot_bound_error_g8(spark, sf):
    ones, t = _error_ones(spark, sf)
    snap = counters.carry_form(ones, 8, 2000, t)
    m = ones.where(F.col("pos") > t - 2000).agg(F.count(F.lit(1)).alias("m"))
    return measures.snapshot_bound(snap, m, 8)


# ---- sliding counts and sums ------------------------------------------------------------------------


@query
def basic_count_error(spark, sf):
    return ladder.count_last_n(streams.events(spark, sf), streams.error_bit(), 2000, 0.1)


@query
def basic_count_rare(spark, sf):
    return ladder.count_last_n(streams.events(spark, sf), F.col("value") > 200, 2000, 0.1)


@query
def basic_count_returns(spark, sf):
    return ladder.count_last_n(streams.lineitem(spark, sf), F.col("l_returnflag") == "R", 20000, 0.05)


@query
def basic_count_returns_bound(spark, sf):
    li = streams.lineitem(spark, sf)
    bit = F.col("l_returnflag") == "R"
    return measures.within_relative(ladder.count_last_n(li, bit, 20000, 0.05), baselines.exact_count(li, bit, 20000), "ones", 0.05)


@query
def basic_count_toxic(spark, sf):
    """A window longer than the stream."""
    return ladder.count_last_n(streams.labels(spark, sf), F.col("toxic") == 1, 1_000_000, 0.1)


@query
def basic_count_incremental(spark, sf):
    ev = streams.events(spark, sf)
    t = ordinal.length(ev)
    mu = max(700, -(-t // 8))
    own = ladder.Ladder(spark, 0.1, 2000)
    for start in range(0, t, max(1, mu)):
        stop = min(t, start + mu)
        own.advance(ev.where(F.col("pos").between(start + 1, stop)), streams.error_bit(), stop - start)
    return own.query()


@query
def basic_count_every_batch(spark, sf):
    ev = streams.events(spark, sf)
    t = ordinal.length(ev)
    ends = [t * i // 5 for i in range(1, 6)]
    return ladder.count_at(ev, streams.error_bit(), 2000, 0.1, ends)


@query
def basic_count_by_type(spark, sf):
    return ladder.count_last_n(streams.events(spark, sf), F.lit(True), 2000, 0.1, by=["event_type"])


@query
def count_all_error(spark, sf):
    return ladder.count_all(table(spark, sf, "events"), streams.error_bit())


@query
def sum_quantity_last_n(spark, sf):
    return ladder.sum_last_n(streams.lineitem(spark, sf), "l_quantity", 20000, 0.1, 50)


@query
def sum_quantity_bound(spark, sf):
    li = streams.lineitem(spark, sf)
    return measures.within_relative(ladder.sum_last_n(li, "l_quantity", 20000, 0.1, 50), baselines.exact_sum(li, "l_quantity", 20000), "total", 0.1)


def _cents(spark, sf):
    return streams.events(spark, sf).select("pos", streams.cents("value").alias("cents"))


@query
def sum_cents_last_n(spark, sf):
    return ladder.sum_last_n(_cents(spark, sf), "cents", 2000, 0.1, (1 << 20) - 1)


@query
def sum_price_last_n(spark, sf):
    od = streams.orders(spark, sf).select("pos", streams.cents("o_totalprice").alias("cents"))
    return ladder.sum_last_n(od, "cents", 5000, 0.1, (1 << 26) - 1)


@query
def sum_quantity_incremental(spark, sf):
    li = streams.lineitem(spark, sf)
    t = ordinal.length(li)
    mu = -(-t // 4)
    own = ladder.SumLadder(spark, 0.1, 20000, 50)
    for start in range(0, t, max(1, mu)):
        stop = min(t, start + mu)
        own.advance(li.where(F.col("pos").between(start + 1, stop)), "l_quantity", stop - start)
    return own.query().select(F.col("est").cast("long").alias("est"), "as_of_pos")


@query
def sum_all_quantity(spark, sf):
    return ladder.sum_all(table(spark, sf, "lineitem"), "l_quantity")


@query
def mean_quantity_last_n(spark, sf):
    return ladder.mean_last_n(streams.lineitem(spark, sf), "l_quantity", 20000, 0.1, 50).select(F.round("est", 6).alias("est"), "as_of_pos")


@query
def hist_last_n_type(spark, sf):
    return ladder.histogram_last_n(streams.events(spark, sf), F.col("event_type"), 2000, 0.1)


@query
def l1_quantity_last_n(spark, sf):
    return ladder.norm_last_n(streams.lineitem(spark, sf), "l_quantity", 1, 20000, 0.1, 50).select(F.round("est", 6).alias("est"), "as_of_pos")


@query
def l2_quantity_last_n(spark, sf):
    return ladder.norm_last_n(streams.lineitem(spark, sf), "l_quantity", 2, 20000, 0.1, 50).select(F.round("est", 6).alias("est"), "as_of_pos")


# ---- whole-stream frequencies -----------------------------------------------------------------------


@query
def mg_tokens_oneshot(spark, sf):
    return frequencies.summarize(streams.tokens(spark, sf), TOKEN_EPS)


def _fed(stream: DataFrame, eps, batches: int):
    t = ordinal.length(stream)
    mu = -(-t // batches)
    own = frequencies.InfiniteFrequency(eps, stream.schema["item"].dataType.simpleString())
    for start in range(0, t, max(1, mu)):
        stop = min(t, start + mu)
        own.process(stream.where(F.col("pos").between(start + 1, stop)), stop - start)
    return own


@query
def mg_tokens_4_batches(spark, sf):
    return _fed(streams.tokens(spark, sf), TOKEN_EPS, 4).estimates()


@query
def mg_partkey_bound(spark, sf):
    items = _items(streams.lineitem(spark, sf), "l_partkey")
    own = _fed(items, 0.01, 10)
    return frequencies.compare(own.state, baselines.exact_frequency(items))


@query
def mg_point_tokens(spark, sf):
    asked = spark.createDataFrame([("the",), ("of",), ("und",), ("neverseen",)], "item string")
    return frequencies.estimate(frequencies.summarize(streams.tokens(spark, sf), TOKEN_EPS), asked)


@query
def hh_tokens(spark, sf):
    tok = streams.tokens(spark, sf)
    return frequencies.hitters(frequencies.summarize(tok, TOKEN_EPS), TOKEN_PHI, TOKEN_EPS, ordinal.length(tok))


@query
def hh_tokens_check(spark, sf):
    tok = streams.tokens(spark, sf)
    m = ordinal.length(tok)
    told = frequencies.hitters(_fed(tok, TOKEN_EPS, 4).state, TOKEN_PHI, TOKEN_EPS, m)
    return measures.hitters(told, baselines.exact_frequency(tok), TOKEN_PHI, TOKEN_EPS, m)


@query
def hh_event_type(spark, sf):
    ev = _items(streams.events(spark, sf), "event_type")
    return frequencies.hitters(frequencies.summarize(ev, 0.02), 0.1, 0.02, ordinal.length(ev))


@query
def hh_props(spark, sf):
    ev = _items(streams.events(spark, sf), F.get_json_object("props", "$.k"))
    m = ordinal.length(ev)
    told = frequencies.hitters(frequencies.summarize(ev, 0.005), 0.01, 0.005, m)
    return measures.hitters(told, baselines.exact_frequency(ev), 0.01, 0.005, m)


@query
def hh_hosts(spark, sf):
    hosts = streams.hosts(spark, sf)
    return frequencies.hitters(frequencies.summarize(hosts, 0.01), 0.02, 0.01, ordinal.length(hosts))


@query
def hh_roles(spark, sf):
    roles = streams.roles(spark, sf)
    return frequencies.hitters(frequencies.summarize(roles, 0.1), 0.2, 0.1, ordinal.length(roles))


# ---- sliding frequencies ----------------------------------------------------------------------------


def _slid(kind, stream: DataFrame, eps=SLIDE_EPS, batches: int = 5):
    t = ordinal.length(stream)
    return frequencies.run(kind(stream.sparkSession, eps, max(1, t // 2)), stream, -(-t // batches), t)


def _slide_compare(own: frequencies.Sliding, stream: DataFrame) -> DataFrame:
    """Every item's exact count and its estimate."""
    return frequencies.compare(own.estimates(), baselines.exact_frequency(stream, own.n, own.t))


@query
def slide_v1_type(spark, sf):
    ev = _items(streams.events(spark, sf), "event_type")
    return _slide_compare(_slid(frequencies.SlidingBasic, ev, 0.05), ev)


@query
def slide_v1_tokens(spark, sf):
    tok = streams.tokens(spark, sf)
    return _slide_compare(_slid(frequencies.SlidingBasic, tok), tok)


@query
def slide_v2_tokens(spark, sf):
    tok = streams.tokens(spark, sf)
    return _slide_compare(_slid(frequencies.SlidingBounded, tok), tok)


@query
def slide_v3_tokens(spark, sf):
    tok = streams.tokens(spark, sf)
    return _slide_compare(_slid(frequencies.SlidingEfficient, tok), tok)


@query
def slide_v3_partkey(spark, sf):
    items = _items(streams.lineitem(spark, sf), "l_partkey")
    return _slide_compare(_slid(frequencies.SlidingEfficient, items, 0.05), items)


@query
def slide_v2_v3_equal(spark, sf):
    ev = _items(streams.events(spark, sf), "user_id")
    a, b = (_slid(k, ev, 0.1).state.select("item", "t", "carry", "last_pos", "q") for k in (frequencies.SlidingBounded, frequencies.SlidingEfficient))
    return a.exceptAll(b).unionByName(b.exceptAll(a)).agg(F.count(F.lit(1)).alias("differences"))


@query
def slide_predict_phi(spark, sf):
    tok = streams.tokens(spark, sf)
    t = ordinal.length(tok)
    gamma = counters.block_length(0)
    return frequencies.predict(None, segments.histogram(tok), gamma, 2 * t, 0, t, 400)[0]


@query
def slide_sift_tokens(spark, sf):
    tok = streams.tokens(spark, sf)
    t = ordinal.length(tok)
    survivors, _ = frequencies.predict(None, segments.histogram(tok), 1, 2 * t, 0, t, 40)
    return ordinal.rank(frequencies.sift(tok, survivors, 40), ["item"]).groupBy("item").agg(F.max("rank").alias("n"), F.max("pos").alias("last_pos"))


@query
def slide_hh_tokens(spark, sf):
    tok = streams.tokens(spark, sf)
    own = _slid(frequencies.SlidingEfficient, tok, HITTER_EPS)
    exact = baselines.exact_frequency(tok, own.n, own.t)
    return measures.hitters(own.hitters(HITTER_PHI), exact, HITTER_PHI, HITTER_EPS, own.n)


@query
def slide_batch_larger_than_window(spark, sf):
    ev = _items(streams.events(spark, sf), "event_type")
    t = ordinal.length(ev)
    own = frequencies.run(frequencies.SlidingEfficient(spark, 0.05, t // 10), ev, t // 4 + 1, t)
    return _slide_compare(own, ev)


@query
def slide_budget(spark, sf):
    """Largest and least error of the bounded version, and what its split allows."""
    tok = streams.tokens(spark, sf)
    own = _slid(frequencies.SlidingBounded, tok)
    split = measures.sliding_budget(SLIDE_EPS, own.n)
    error = F.col("f") - F.col("est")
    return _slide_compare(own, tok).agg(F.max(error).alias("largest"), F.min(error).alias("least"), F.lit(round(split["total"], 6)).alias("allowed"))


def _with_nulls(spark, sf):
    """Event types, null for every third event."""
    return _items(streams.events(spark, sf), F.when(F.col("event_id") % 3 != 0, F.col("event_type")))


@query
def null_items_sliding(spark, sf):
    """Null is an item like any other, in all three versions."""
    ev, out = _with_nulls(spark, sf), None
    for name, kind in (("v1", frequencies.SlidingBasic), ("v2", frequencies.SlidingBounded), ("v3", frequencies.SlidingEfficient)):
        part = _slide_compare(_slid(kind, ev, 0.05), ev).select(F.lit(name).alias("method"), "item", "f", "est")
        out = part if out is None else out.unionByName(part)
    return out


@query
def null_items_whole_stream(spark, sf):
    """Summary, sketch and both without nulls."""
    ev, own = _with_nulls(spark, sf), _sketch()
    asked = segments.histogram(ev)
    named = {"summary": frequencies.estimate(frequencies.summarize(ev, 0.3), asked), "sketch": own.point(asked, own.cells(ev)), "no_null": frequencies.summarize(ev, 0.3, null_as_item=False)}
    out = None
    for name, df in named.items():
        part = df.select(F.lit(name).alias("method"), "item", "est")
        out = part if out is None else out.unionByName(part)
    return out


# ---- count-min --------------------------------------------------------------------------------------


def _sketch():
    return count_min.CountMin(*SKETCH)


@query
def cms_cells_user(spark, sf):
    return _sketch().cells(table(spark, sf, "events"), "user_id")


@query
def cms_minibatches_user(spark, sf):
    ev = _items(streams.events(spark, sf), "user_id")
    own, t = _sketch(), ordinal.length(ev)
    for start in range(0, t, max(1, -(-t // 4))):
        own.process(ev.where(F.col("pos").between(start + 1, start + -(-t // 4))))
    return own.state


@query
def cms_point_user(spark, sf):
    ev, own = table(spark, sf, "events"), _sketch()
    return own.point(ev, own.cells(ev, "user_id"), "user_id")


@query
def cms_point_tokens(spark, sf):
    tok, own = streams.tokens(spark, sf), count_min.CountMin(0.001, 0.01)
    return own.point(tok, own.cells(tok))


@query
def cms_error_tokens(spark, sf):
    tok, own = streams.tokens(spark, sf), count_min.CountMin(0.001, 0.01)
    error = measures.sketch_error(own.point(tok, own.cells(tok)), segments.histogram(tok), 0.001, ordinal.length(tok))
    return error.select("items", "below", (F.col("over_share") <= 0.01).alias("share_ok"))


def _quantities(spark, sf):
    return table(spark, sf, "lineitem").select(F.col("l_quantity").cast("long").alias("v"))


@query
def cms_range_quantity(spark, sf):
    own = count_min.Dyadic(6, *SKETCH)
    return own.range(own.cells(_quantities(spark, sf), "v"), [(1, 10), (7, 33), (0, 63), (50, 50)])


@query
def cms_quantile_quantity(spark, sf):
    df, own = _quantities(spark, sf), count_min.Dyadic(6, *SKETCH)
    return own.quantiles(own.cells(df, "v"), df.count(), [0.1, 0.25, 0.5, 0.75, 0.9])


@query
def cms_hh_quantity(spark, sf):
    df, own = _quantities(spark, sf), count_min.Dyadic(6, *SKETCH)
    return own.hitters(own.cells(df, "v"), df.count(), 0.0195)


@query
def cms_hh_partkey(spark, sf):
    df = table(spark, sf, "lineitem").select(F.col("l_partkey").alias("item"))
    return count_min.heavy_from_histogram(_sketch(), df, 0.001, df.count()).select("item", "est")


@query
def cms_merge_halves(spark, sf):
    df, own = table(spark, sf, "lineitem"), _sketch()
    even = F.col("l_orderkey") % 2 == 0
    return count_min.merge(own.cells(df.where(even), "l_partkey"), own.cells(df.where(~even), "l_partkey"))


@query
def cms_builtin_user(spark, sf):
    """Items counted, rows and columns, from the head of the engine's own sketch: 4 bytes of version, then 8, 4 and 4."""
    made = count_min.builtin(table(spark, sf, "events"), "user_id", *SKETCH, 1)
    return made.select(*[F.conv(F.hex(F.substring("sketch", at, n)), 16, 10).cast("long").alias(name) for name, at, n in (("total", 5, 8), ("rows", 13, 4), ("columns", 17, 4))])


# ---- baselines --------------------------------------------------------------------------------------


@query
def seq_mg_type(spark, sf):
    ev = _items(streams.events(spark, sf), F.get_json_object("props", "$.k"))
    told = baselines.mg_sequential(ev, 50)
    return frequencies.bound(told, baselines.exact_frequency(ev), F.lit(ordinal.length(ev) / 50))


@query
def seq_sampling_counter(spark, sf):
    ones, t = _error_ones(spark, sf)
    return baselines.sampling_counter_seq(ones, 8, 2000, t).select(_joined("q").alias("q"), "carry", "value")


@query
def seq_sliding_type(spark, sf):
    ev = _items(streams.events(spark, sf), "event_type")
    t = ordinal.length(ev)
    return frequencies.bound(baselines.sliding_seq(ev, 0.05, t // 2, t), baselines.exact_frequency(ev, t // 2, t), F.lit(0.05 * (t // 2)))


@query
def seq_cms_user(spark, sf):
    return baselines.cms_sequential(_items(streams.events(spark, sf), "user_id"), *count_min.dims(*SKETCH), 1)


@query
def exp_hist_error(spark, sf):
    ev = streams.events(spark, sf)
    t = ordinal.length(ev)
    est = baselines.exp_histogram(ev, streams.error_bit(), 2000, 0.1, t)
    met = est.crossJoin(baselines.exact_count(ev, streams.error_bit(), 2000, t))
    return met.select(F.col("ones").alias("m"), (F.abs(F.col("est") - F.col("ones")) <= 0.1 * F.col("ones")).alias("within"))


@query
def wave_count_error(spark, sf):
    ev = streams.events(spark, sf)
    t = ordinal.length(ev)
    est = baselines.wave_count(ev, streams.error_bit(), 2000, 0.1, t)
    met = est.crossJoin(baselines.exact_count(ev, streams.error_bit(), 2000, t))
    return met.select(F.col("ones").alias("m"), (F.abs(F.col("est") - F.col("ones")) <= 0.1 * F.col("ones")).alias("within"))


@query
def wave_sum_quantity(spark, sf):
    li = streams.lineitem(spark, sf)
    t = ordinal.length(li)
    est = baselines.wave_sum(li, "l_quantity", 20000, 0.1, 50, t)
    met = est.crossJoin(baselines.exact_sum(li, "l_quantity", 20000, t))
    return met.select(F.col("total").alias("s"), (F.abs(F.col("est") - F.col("total")) <= 0.1 * F.col("total")).alias("within"))


def _independent(spark, sf, p: int = 8, size: int = 500, make=baselines.independent_of_histograms):
    tok = streams.tokens(spark, sf)
    t = ordinal.length(tok)
    return tok, t, make(tok, size, p, t)


@query
def indep_mg_flat(spark, sf):
    tok, _, parts = _independent(spark, sf)
    return frequencies.compare(baselines.merge_flat(parts, 500), baselines.exact_frequency(tok))


@query
def indep_mg_tree(spark, sf):
    tok, _, parts = _independent(spark, sf)
    return frequencies.compare(baselines.merge_tree(parts, 500, 8), baselines.exact_frequency(tok))


@query
def indep_mg_sequential(spark, sf):
    """Each summary made one item at a time: what separate processors hold keeps the bound."""
    tok, t, parts = _independent(spark, sf, make=baselines.independent)
    return frequencies.bound(baselines.merge_tree(parts, 500, 8), baselines.exact_frequency(tok), F.lit(t / 500))


@query
def indep_memory(spark, sf):
    _, _, parts = _independent(spark, sf)
    return parts.groupBy("part").agg(F.count(F.lit(1)).alias("counters"))


@query
def sampled_hh_tokens(spark, sf):
    tok = streams.tokens(spark, sf)
    return baselines.sampled_hitters(tok, 0.1, TOKEN_PHI, ordinal.length(tok))


@query
def single_counter_error(spark, sf):
    ev = streams.events(spark, sf)
    return baselines.single_counter(ev, streams.error_bit(), 64, 2000, ordinal.length(ev)).select(F.col("value").cast("long").alias("value"), "blocks")


@query
def builtin_sketches(spark, sf):
    ev = table(spark, sf, "events")
    exact = F.countDistinct("user_id")
    return ev.agg((F.abs(F.approx_count_distinct("user_id") - exact) <= 0.1 * exact).alias("distinct_ok"), F.percentile_approx("user_id", 0.5, 10000).isNotNull().alias("median_ok"))


@query
def builtin_freq_items(spark, sf):
    return table(spark, sf, "events").stat.freqItems(["event_type"], 0.1).select(F.array_join(F.sort_array("event_type_freqItems"), ",").alias("items"))


# ---- measures ---------------------------------------------------------------------------------------


@query
def lower_bound_twin(spark, sf):
    """A method that skips a fifth of the stream misses an item that fills it."""
    ev = _items(streams.events(spark, sf), "user_id")
    t = ordinal.length(ev)
    skips = measures.fooled(ev, F.col("pos") % 5 != 0, -1, 0.2, t, segments.histogram)
    return skips.select("y_is_heavy", "y_is_reported", F.lit(measures.examined_needed(t, 0.2)).cast("long").alias("needed"))


_SLIDING = (("v1", frequencies.SlidingBasic), ("v2", frequencies.SlidingBounded), ("v3", frequencies.SlidingEfficient))


@query
def cost_words_table(spark, sf):
    """Words that each method keeps; the exact histogram, the exact window, and eight summaries beside them."""
    ev = _items(streams.events(spark, sf), "user_id")
    t = ordinal.length(ev)
    rows = [(name, counters.words(_slid(kind, ev, 0.1).state).first()["words"]) for name, kind in _SLIDING]
    d, w = count_min.dims(*SKETCH)
    held = {"summary": frequencies.summarize(ev, 0.1), "independent_8": baselines.independent_of_histograms(ev, 10, 8, t).select("item", "est"), "exact_histogram": segments.histogram(ev)}
    rows += [(name, measures.summary_words(df).first()["words"]) for name, df in held.items()]
    # The window itself, in order, and the counts of its items.
    rows += [("exact_window", t // 2 + measures.summary_words(baselines.exact_frequency(ev, t // 2, t)).first()["words"]), ("sketch", measures.sketch_words(d, w))]
    return spark.createDataFrame(rows, "method string, words long")


@query
def cost_depth_table(spark, sf):
    """Dependent exchanges and broadcasts of each method's plans over all events, as planned and as run, and the rows of the run."""
    named = streams.events(spark, sf).select("pos", F.col("user_id").alias("item"), "event_type", streams.cents("value").alias("cents"))
    raw, _ = materialize(named, "depth")
    t, ev, own = ordinal.length(raw), raw.select("item", "pos"), _sketch()
    hist, cells = segments.histogram(ev), own.cells(ev)
    one, n = F.col("event_type") == "error", max(1, t)
    # An empty counter for every user, and the counters after all events as one minibatch.
    state, _ = materialize(counters.new_state(hist.select("item", F.lit(4).alias("gamma"), F.lit(None).alias("cap")), n, 0), "depth-state")
    moved = counters.advance(state, *counters.batch_ones(ev, ["item"]), ["item"], ["item"], t)
    advanced, _ = materialize(moved, "depth-advanced")
    plans = {
        "histogram": hist,
        "summary": frequencies.summarize(ev, 0.01),
        "sketch": cells,
        "sketch_point": own.point(ev, cells),
        "ladder": ladder.count_last_n(raw, one, 2000, 0.1, t),
        "ladder_sum": ladder.sum_last_n(raw.select("pos", "cents"), "cents", 2000, 0.1, (1 << 20) - 1, t),
        "sliding_predict": frequencies.predict(state, hist, 4, n, 0, t, 80)[0],
        "sliding_sift": frequencies.sift(ev, hist, state.count()),
        "sliding_advance": moved,
        "sliding_prune": frequencies.prune(advanced, 80),
        "independent_tree": baselines.merge_tree(baselines.independent_of_histograms(ev, 10, 8, t), 10, 8),
    }
    rows = [(k, *measures.depth(v).values(), *measures.depth_of_run(v).values()) for k, v in plans.items()]
    return spark.createDataFrame(rows, "method string, exchanges int, broadcasts int, exchanges_run int, broadcasts_run int, rows long")


@query
def cost_work_optimal(spark, sf):
    """Rows that the second minibatch of a summary reads (its items, its histogram and the state), by its length."""
    ev, rows = _items(streams.events(spark, sf), "user_id"), []
    for mu in (10, 100, 400):
        own = frequencies.InfiniteFrequency(0.01, "bigint")
        own.process(ev.where(F.col("pos") <= mu), mu)
        batch = ev.where(F.col("pos").between(mu + 1, 2 * mu))
        read = batch.count() + segments.histogram(batch).count() + own.state.count()
        rows.append((mu, measures.is_work_optimal(mu, 0.01), read, measures.amortised(read, mu)))
    return spark.createDataFrame(rows, "mu long, optimal boolean, rows long, rows_per_item double")


@query
def work_per_minibatch(spark, sf):
    """Items, items ranked, counters and words of every minibatch of the three sliding versions, for two lengths."""
    ev, rows = _items(streams.events(spark, sf), "user_id"), []
    t = ordinal.length(ev)
    for parts in (3, 6):
        for name, kind in _SLIDING:
            own = kind(spark, 0.1, max(1, t // 2), "bigint")
            own.noting = True
            frequencies.run(own, ev, -(-t // parts), t)
            rows += [(name, parts, i, *w.values()) for i, w in enumerate(own.work)]
    return spark.createDataFrame(rows, "method string, parts int, batch int, items long, ranked long, counters long, words long")


@query
def work_ladder(spark, sf):
    """1s, sampled rows (all levels, at most cap + 1 each) and words of every minibatch of a ladder, for two errors."""
    ev, rows = streams.events(spark, sf), []
    t = ordinal.length(ev)
    mu = max(1, -(-t // 4))
    for eps in (0.2, 0.05):
        own = ladder.Ladder(spark, eps, 2000)
        for start in range(0, t, mu):
            batch, length = ev.where(F.col("pos").between(start + 1, min(t, start + mu))), min(t, start + mu) - start
            ranked, counted = counters.batch_ones(segments.compact(batch, streams.error_bit()), [])
            sampled = counters.sampled_ones(own.state, ranked, ["level"], []).count()
            own.advance(batch, streams.error_bit(), length)
            rows.append((eps, start // mu, counted.first()["ones"], sampled, counters.words(own.state).first()["words"]))
    return spark.createDataFrame(rows, "eps double, batch int, ones long, sampled long, words long")


@query
def sweep_independent_merge(spark, sf):
    """As p grows: rows that p summaries hold and one node reads, rounds and rows on the path of a tree, one shared summary."""
    tok = streams.tokens(spark, sf)
    t, out = ordinal.length(tok), None
    shared = frequencies.augment(None, segments.histogram(tok), 200).agg(F.count(F.lit(1)).alias("shared"))
    for p in (2, 4, 8, 16):
        row = baselines.merge_cost(baselines.independent_of_histograms(tok, 200, p, t), 200, p).crossJoin(F.broadcast(shared))
        out = row if out is None else out.unionByName(row)
    return out


@query
def work_rows_sift(spark, sf):
    """Rows before and after the sift."""
    tok = streams.tokens(spark, sf)
    t = ordinal.length(tok)
    survivors, _ = frequencies.predict(None, segments.histogram(tok), 1, 2 * t, 0, t, 40)
    kept, seen = measures.observed_rows(frequencies.sift(tok, survivors, 40), f"sift-{uuid.uuid4().hex}")
    kept.count()
    return spark.createDataFrame([(t, seen.get["rows"])], "rows_in long, rows_out long")


@query
def relative_error_returns(spark, sf):
    li = streams.lineitem(spark, sf)
    bit = F.col("l_returnflag") == "R"
    met = ladder.count_last_n(li, bit, 20000, 0.05).crossJoin(F.broadcast(baselines.exact_count(li, bit, 20000)))
    return met.select(F.round(measures.relative(F.col("est"), F.col("ones")), 9).alias("relative"))


@query
def additive_error_tokens(spark, sf):
    tok = streams.tokens(spark, sf)
    m = ordinal.length(tok)
    met = frequencies.compare(frequencies.summarize(tok, TOKEN_EPS), baselines.exact_frequency(tok))
    error = measures.additive(F.col("est"), F.col("f"), m)
    return met.agg(F.round(F.max(error), 9).alias("largest"), F.round(F.min(error), 9).alias("least"))


# ---- surrounding operators --------------------------------------------------------------------------


@query
def op_scan_project_filter(spark, sf):
    ev = table(spark, sf, "events").where((F.col("value") > 100) & F.col("event_type").isin("error", "click"))
    return ev.select("event_id", F.when(F.col("event_type") == "error", 1).otherwise(0).alias("is_error"), F.round("value", 2).alias("value"))


@query
def op_csv_json_roundtrip(spark, sf):
    nation, root = table(spark, sf, "nation"), f"{scratch_dir(spark)}/roundtrip-{uuid.uuid4().hex}"
    files.write(nation, f"{root}/csv", "csv")
    files.write(files.read(spark, f"{root}/csv", "csv", nation.schema), f"{root}/json", "json")
    return files.read(spark, f"{root}/json", "json", nation.schema).groupBy("n_regionkey").agg(F.count(F.lit(1)).alias("n"), F.min("n_name").alias("first_name"))


@query
def op_hash_join_hitters_part(spark, sf):
    counted = segments.histogram(table(spark, sf, "lineitem"), "l_partkey")
    return counted.join(table(spark, sf, "part"), F.col("item") == F.col("p_partkey")).where("freq >= 40").select("p_partkey", "p_name", "freq")


@query
def op_broadcast_join_region(spark, sf):
    # nation has 25 rows and region 5 at every scale.
    nation, region = (F.broadcast(table(spark, sf, t)) for t in ("nation", "region"))
    joined = table(spark, sf, "orders").join(table(spark, sf, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(nation, F.col("c_nationkey") == F.col("n_nationkey")).join(region, F.col("n_regionkey") == F.col("r_regionkey"))
    return joined.groupBy("r_name").agg(F.count(F.lit(1)).alias("n"))


@query
def op_semi_anti_survivors(spark, sf):
    tok = streams.tokens(spark, sf)
    told = hh_tokens(spark, sf).select("item")
    kept = tok.join(F.broadcast(told), "item", "left_semi").agg(F.lit("kept").alias("side"), F.count(F.lit(1)).alias("n"))
    return kept.unionByName(tok.join(F.broadcast(told), "item", "left_anti").agg(F.lit("dropped").alias("side"), F.count(F.lit(1)).alias("n")))


@query
def op_full_outer_summary_hist(spark, sf):
    li = table(spark, sf, "lineitem")
    a = segments.histogram(li.where("l_orderkey % 2 = 0"), "l_partkey").withColumnRenamed("freq", "even")
    b = segments.histogram(li.where("l_orderkey % 2 = 1"), "l_partkey").withColumnRenamed("freq", "odd")
    return a.join(b, "item", "full").select("item", F.coalesce("even", F.lit(0)).alias("even"), F.coalesce("odd", F.lit(0)).alias("odd"))


@query
def op_range_join_dyadic(spark, sf):
    nodes = spark.createDataFrame([(lv, k << lv, ((k + 1) << lv) - 1) for lv in (3, 4) for k in range(64 >> lv)], "level int, lo long, hi long")
    joined = _quantities(spark, sf).groupBy("v").agg(F.count(F.lit(1)).alias("c")).join(F.broadcast(nodes), F.col("v").between(F.col("lo"), F.col("hi")))
    return joined.groupBy("level", "lo").agg(F.sum("c").alias("n"))


@query
def op_asof_batch_state(spark, sf):
    """For each event the estimate of its type in the newest state that was committed by then, and when that was."""
    ev = streams.events(spark, sf).select("event_id", "pos", F.col("event_type").alias("item"))
    t, own, states = ordinal.length(ev), frequencies.InfiniteFrequency(0.02), None
    mu = max(1, -(-t // 4))
    for start in range(0, t, mu):
        stop = min(t, start + mu)
        own.process(ev.where(F.col("pos").between(start + 1, stop)), stop - start)
        now, _ = materialize(own.estimates(), "state")
        states = now if states is None else states.unionByName(now)
    if states is None:
        states = own.estimates()
    known = states.withColumnRenamed("as_of_pos", "pos")
    return asof.join_asof(ev, known, "pos", ["item"], chunk=1 << 20).select("event_id", "est", F.col("pos_since").alias("as_of_pos"))


@query
def op_theta_join(spark, sf):
    nation, region = table(spark, sf, "nation"), table(spark, sf, "region")
    return nation.join(F.broadcast(region), F.col("n_regionkey") < F.col("r_regionkey")).groupBy("n_nationkey").agg(F.count(F.lit(1)).alias("n"))


def _by_day(spark, sf):
    return table(spark, sf, "events").select("event_type", F.date_format("ts", "yyyy-MM-dd").alias("day"))


@query
def op_cube(spark, sf):
    return _by_day(spark, sf).cube("event_type", "day").agg(F.grouping_id().cast("long").alias("gid"), F.count(F.lit(1)).alias("n"))


@query
def op_rollup(spark, sf):
    return _by_day(spark, sf).rollup("event_type", "day").agg(F.grouping_id().cast("long").alias("gid"), F.count(F.lit(1)).alias("n"))


@query
def op_grouping_sets(spark, sf):
    grouped = _by_day(spark, sf).groupingSets([["event_type"], ["day"]], "event_type", "day")
    return grouped.agg(F.count(F.lit(1)).alias("n"))


@query
def op_distinct_agg(spark, sf):
    return table(spark, sf, "events").groupBy("event_type").agg(F.countDistinct("user_id").alias("users"), F.sum_distinct("user_id").alias("ids"))


@query
def op_approx_distinct(spark, sf):
    exact, near = F.countDistinct("user_id"), F.approx_count_distinct("user_id", 0.01)
    return table(spark, sf, "events").agg(exact.alias("users"), (F.abs(near - exact) <= 0.05 * exact).alias("near"))


@query
def op_window_rank(spark, sf):
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return table(spark, sf, "customer").select("c_custkey", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"))


@query
def op_window_lag(spark, sf):
    w = Window.partitionBy("user_id").orderBy("event_id")
    return table(spark, sf, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"))


@query
def op_window_running(spark, sf):
    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, 0)
    return table(spark, sf, "events").select("event_id", F.sum(streams.cents("value")).over(w).alias("running"))


@query
def op_window_last_n_exact(spark, sf):
    ev = table(spark, sf, "events").select("event_id", "user_id", F.col("event_id").alias("pos"), streams.cents("value").alias("cents"))
    return baselines.exact_sum_at_each(ev, "cents", 10, ["user_id"]).select("event_id", "last_sum")


@query
def op_topk(spark, sf):
    return segments.histogram(streams.tokens(spark, sf)).orderBy(F.desc("freq"), "item").limit(20)


@query
def op_topk_per_group(spark, sf):
    counted = table(spark, sf, "events").groupBy("event_type", "user_id").agg(F.count(F.lit(1)).alias("n"))
    w = Window.partitionBy("event_type").orderBy(F.desc("n"), "user_id")
    return counted.withColumn("rn", F.row_number().over(w)).where("rn <= 3")


@query
def op_set_ops(spark, sf):
    tok = streams.tokens(spark, sf)
    told, exact = hh_tokens(spark, sf).select("item"), baselines.exact_hitters(tok, TOKEN_PHI, ordinal.length(tok)).select("item")
    named = [("union", told.union(exact).distinct()), ("intersect", told.intersect(exact)), ("missed", exact.exceptAll(told))]
    out = None
    for name, df in named:
        part = df.agg(F.lit(name).alias("op"), F.count(F.lit(1)).alias("n"))
        out = part if out is None else out.unionByName(part)
    return out


@query
def op_strings(spark, sf):
    d = table(spark, sf, "documents")
    return d.select("doc_id", F.md5(F.coalesce("text", F.lit(""))).alias("md5"), F.size(F.split("source", "c")).cast("long").alias("parts"), F.upper("lang").alias("lang"), F.concat_ws("-", "lang", "source").alias("both"))


@query
def op_dates(spark, sf):
    ev = table(spark, sf, "events")
    return ev.select("event_id", F.hour("ts").cast("long").alias("hour"), F.date_format("ts", "yyyy-MM-dd").alias("day"), F.dayofyear("ts").cast("long").alias("doy"))


@query
def op_math(spark, sf):
    ev = table(spark, sf, "events")
    return ev.select("event_id", F.expr("event_id div 7").alias("d"), F.pmod("event_id", F.lit(7)).alias("m"), F.expr("shiftleft(user_id, 2)").alias("s"), F.getbit("event_id", F.lit(3)).cast("long").alias("b"), F.ceil("value").alias("c"), F.round(F.ln(F.col("value") + 1), 6).alias("l"))


@query
def op_arrays(spark, sf):
    e = table(spark, sf, "embeddings")
    return e.select("vec_id", F.size("embedding").cast("long").alias("n"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"), F.round(F.array_max("embedding").cast("double"), 6).alias("top"))


@query
def op_maps(spark, sf):
    counted = table(spark, sf, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))
    maps = counted.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return maps.select("user_id", F.coalesce(F.col("m")["error"], F.lit(0)).alias("errors"), F.size("m").cast("long").alias("types"))


@query
def op_json(spark, sf):
    return table(spark, sf, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


def _framed(spark, sf, **frame):
    counted = minibatches.event_time_counts(table(spark, sf, "events"), "ts", "1 hour", "1 hour", ["event_type"], **frame)
    return counted.select(F.date_format("frame.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", "n")


@query
def op_tumbling(spark, sf):
    return _framed(spark, sf)


@query
def op_sliding(spark, sf):
    return _framed(spark, sf, slide="30 minutes")


@query
def op_session(spark, sf):
    counted = minibatches.event_time_counts(table(spark, sf, "events"), "ts", "1 hour", "1 hour", ["user_id"], gap="30 minutes")
    return counted.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.sum("n").alias("n"))


def _as_files(spark, df: DataFrame, part: str, order: list) -> str:
    """``df`` as one file for each value of ``part``, written in that order."""
    root = f"{scratch_dir(spark)}/arriving-{uuid.uuid4().hex}"
    for k in order:
        df.where(F.col(part) == k).drop(part).coalesce(1).write.mode("append").parquet(root)
    return root


@query
def op_stream_file_counts(spark, sf):
    ev = table(spark, sf, "events")
    root = _as_files(spark, ev.withColumn("_part", (F.col("event_id") % 5).cast("int")), "_part", [0, 1, 2, 3, 4])
    state = f"{scratch_dir(spark)}/state-{uuid.uuid4().hex}"
    minibatches.run(files.file_stream(spark, root, ev.schema), minibatches.frequency_updater(spark, state, 0.01, "event_type"), f"{state}-checkpoint")
    store = minibatches.VersionedState(spark, state)
    return store.read(store.versions()[-1])[0]


@query
def op_stream_sliding(spark, sf):
    """Windowed frequencies of a file stream; few items, so the bounds can be told exactly."""
    ev = table(spark, sf, "events")
    t = ev.count()
    root = _as_files(spark, ev.withColumn("_part", F.expr(f"cast(event_id * 4 div {t} as int)")), "_part", [0, 1, 2, 3])
    state = f"{scratch_dir(spark)}/state-{uuid.uuid4().hex}"
    minibatches.run(files.file_stream(spark, root, ev.schema), minibatches.sliding_updater(spark, state, 0.05, t // 2, ["event_id"], "event_type"), f"{state}-checkpoint")
    store = minibatches.VersionedState(spark, state)
    method = frequencies.SlidingEfficient(spark, 0.05, t // 2)
    method.state, method.t = store.read(store.versions()[-1])
    exact = baselines.exact_frequency(_items(streams.events(spark, sf), "event_type"), t // 2, t)
    return frequencies.compare(method.estimates(), exact)


@query
def slide_v1_keyed_state(spark, sf):
    """The basic version held by the engine's state store, an item's counter a key; users, over a short window."""
    ev = _items(streams.events(spark, sf), "user_id")
    t, eps = ordinal.length(ev), 0.2
    n = max(1, t // 50)
    gamma = max(1, n // (2 * 5))
    root = _as_files(spark, ev.withColumn("_part", F.expr(f"cast((pos - 1) * 4 div {max(1, t)} as int)")), "_part", [0, 1, 2, 3])
    state = f"{scratch_dir(spark)}/keyed-{uuid.uuid4().hex}"
    changed = keyed.counters(files.file_stream(spark, root, ev.schema), gamma, n)
    written = changed.writeStream.outputMode("update").foreachBatch(lambda batch, _: batch.write.mode("append").parquet(f"{state}-counters"))
    written.option("checkpointLocation", f"{state}-checkpoint").trigger(availableNow=True).start().awaitTermination()
    counted = spark.read.schema("item bigint, q array<long>, carry long, last_pos long").parquet(f"{state}-counters")
    return frequencies.compare(keyed.estimates(counted, gamma, n, t), baselines.exact_frequency(ev, n, t))


@query
def op_stream_late(spark, sf):
    """The older half of the events arrives last: item-counting methods take it, a watermark drops it."""
    ev = table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    n = ev.count()
    # The engine drops rows by the watermark of the batch before, so the newer half comes in two files.
    part = F.when(F.col("event_id") * 4 >= 3 * n, 2).when(F.col("event_id") * 2 >= n, 1).otherwise(0)
    root = _as_files(spark, ev.withColumn("_part", part), "_part", [2, 1, 0])
    state = f"{scratch_dir(spark)}/late-{uuid.uuid4().hex}"
    arriving = files.file_stream(spark, root, ev.schema)
    minibatches.run(arriving, minibatches.frequency_updater(spark, f"{state}-items", 0.01, "event_type"), f"{state}-checkpoint-1")
    store = minibatches.VersionedState(spark, f"{state}-items")
    taken = store.read(store.versions()[-1])[1]

    def note(batch: DataFrame, batch_id: int) -> None:
        batch.select(F.col("frame.start").alias("start"), "event_type", "n").withColumn("batch", F.lit(batch_id)).write.mode("append").parquet(f"{state}-windows")

    framed = minibatches.event_time_counts(files.file_stream(spark, root, ev.schema), "ts", "0 seconds", "1 hour", ["event_type"])
    framed.writeStream.outputMode("update").foreachBatch(note).option("checkpointLocation", f"{state}-checkpoint-2").trigger(availableNow=True).start().awaitTermination()
    newest = Window.partitionBy("start", "event_type").orderBy(F.desc("batch"))
    counted = spark.read.parquet(f"{state}-windows").withColumn("r", F.row_number().over(newest)).where("r = 1").agg(F.sum("n").alias("n"))
    return counted.select(F.lit("event_time").alias("kind"), "n").unionByName(spark.createDataFrame([("item_count", taken)], "kind string, n long"))


@query
def op_stream_dedup(spark, sf):
    """Every event arrives twice, in files that overlap by half; within the watermark each is kept once."""
    ev = table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    n = ev.count()
    half = F.when(F.col("event_id") * 2 < n, 0).otherwise(1)
    twice = ev.withColumn("_part", F.explode(F.array(half, half + 1)))
    root = _as_files(spark, twice, "_part", [0, 1, 2])
    state = f"{scratch_dir(spark)}/dedup-{uuid.uuid4().hex}"
    once = minibatches.distinct_in_watermark(files.file_stream(spark, root, ev.schema), "ts", "3650 days", ["event_id"])
    once.writeStream.format("parquet").option("path", f"{state}-rows").option("checkpointLocation", f"{state}-checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{state}-rows").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("event_id").alias("ids"))


@query
def op_stream_rate(spark, sf):
    """Frequencies of the users over seven items, which a source that counts releases: a quarter of the events a minibatch."""
    state = f"{scratch_dir(spark)}/rate-{uuid.uuid4().hex}"
    ev = ordinal.assign(table(spark, sf, "events").select("event_id", "user_id"), ["event_id"])
    numbered = files.counted_stream(spark, max(1, -(-ordinal.length(ev) // 4)))
    released = numbered.join(ev, F.col("value") + 1 == F.col("pos")).select((F.col("user_id") % 7).alias("item"))
    for _ in range(4):
        # The source gives one minibatch a run; the checkpoint holds where it stopped.
        minibatches.run(released, minibatches.frequency_updater(spark, state, 0.1), f"{state}-checkpoint")
    store = minibatches.VersionedState(spark, state)
    return store.read(store.versions()[-1])[0]


@query
def op_udf(spark, sf):
    sql_functions.register(spark)
    sql_functions.view(table(spark, sf, "events"), "freqstream_events")
    return spark.sql("SELECT event_id, is_power_of_two(event_id) AS p2, snapshot_value(array(1L, 2L), event_id, 8L) AS v, cms_column(user_id, 12345, 67890, 42, 272) AS col FROM freqstream_events")


@query
def op_udtf_levels(spark, sf):
    """The levels of a ladder over all events of each type, by a table function."""
    sql_functions.register(spark)
    sql_functions.view(segments.histogram(table(spark, sf, "events"), "event_type"), "freqstream_lengths")
    return spark.sql("SELECT item, freq AS n, level, gamma, cap FROM freqstream_lengths, LATERAL ladder_levels('0.1', freq)")


@query
def op_udtf_cover(spark, sf):
    """The binary intervals that make up each order's range of quantities, by a table function called once a range."""
    sql_functions.register(spark)
    quantity = F.col("l_quantity").cast("long")
    ranges = table(spark, sf, "lineitem").groupBy("l_orderkey").agg(F.min(quantity).alias("lo"), F.max(quantity).alias("hi"))
    sql_functions.view(ranges.where("lo IS NOT NULL").groupBy("lo", "hi").agg(F.count(F.lit(1)).alias("orders")), "freqstream_ranges")
    return spark.sql("SELECT lo, hi, orders, level, node FROM freqstream_ranges, LATERAL dyadic_cover(6, lo, hi)")


@query
def op_pandas_agg(spark, sf):
    """A grouped Arrow function beside its built-in twin."""
    import pyarrow as pa

    def spread(groups):
        d = groups.to_pydict()
        return pa.Table.from_pydict({"event_type": [d["event_type"][0]], "lo": [min(d["event_id"])], "hi": [max(d["event_id"])]})

    return table(spark, sf, "events").select("event_type", "event_id").groupBy("event_type").applyInArrow(spread, "event_type string, lo long, hi long")


# ---- experiments: how each measure moves with its parameters ------------------------------------------


@query
def sweep_ladder_error(spark, sf):
    """Smaller eps: more levels and blocks, errors within eps at every setting."""
    li = streams.lineitem(spark, sf)
    bit, t = F.col("l_returnflag") == "R", ordinal.length(li)
    ones, out = segments.compact(li, bit), None
    exact = baselines.exact_count(li, bit, 20000, t)
    for eps in (0.4, 0.2, 0.1, 0.05):
        values = counters.closed_form(ones, ladder.level_table(spark, eps, 20000), 20000, t)
        row = ladder.pick(values).crossJoin(F.broadcast(exact)).crossJoin(values.agg(F.count(F.lit(1)).alias("levels"), F.sum(F.least("blocks", "cap")).alias("blocks")))
        part = row.select(F.lit(eps).alias("eps"), "levels", "blocks", F.col("ones").alias("m"), "est", measures.relative(F.col("est"), F.col("ones")).between(0, eps).alias("within"))
        out = part if out is None else out.unionByName(part)
    return out


@query
def sweep_ladder_space(spark, sf):
    """Blocks that a ladder may hold, which grow with 1/eps and with the logarithm of n, and those it holds of the errors."""
    ev, grid = streams.events(spark, sf), (0.2, 0.1, 0.05)
    t, ones, out = ordinal.length(ev), segments.compact(ev, streams.error_bit()), None
    for n in sorted({max(1, t // share) for share in (100, 10, 1)}):
        # The ladders of all errors in one pass: the number of an error stands before the level.
        rows = [(64 * i + level, gamma, cap) for i, eps in enumerate(grid) for level, gamma, cap in ladder.levels(eps, n)]
        plan = spark.createDataFrame(rows, "level int, gamma long, cap long")
        met = plan.join(counters.closed_form(ones, plan, n, t).select("level", "blocks"), "level", "left")
        eps = F.element_at(F.array(*map(F.lit, grid)), (F.expr("level div 64") + 1).cast("int"))
        part = met.groupBy(eps.alias("eps"), F.lit(n).cast("long").alias("n")).agg(F.count(F.lit(1)).cast("int").alias("levels"), F.sum("cap").alias("words"), F.sum(F.least(F.coalesce("blocks", F.lit(0)), "cap")).alias("held"))
        out = part if out is None else out.unionByName(part)
    return out


@query
def sweep_summary_error(spark, sf):
    """Smaller eps: more rows, smaller largest error, always within eps m."""
    tok = streams.tokens(spark, sf)
    m, hist, out = ordinal.length(tok), segments.histogram(tok), None
    for eps in (0.02, 0.01, 0.005, 0.002):
        error = F.col("f") - F.col("est")
        part = frequencies.compare(frequencies.summarize(tok, eps), hist).agg(F.lit(eps).alias("eps"), F.count_if(F.col("est") > 0).alias("counters"), F.max(error).alias("largest"), F.min(error).alias("least"), F.lit(m).cast("long").alias("m"))
        out = part if out is None else out.unionByName(part)
    return out


@query
def sweep_sketch_error(spark, sf):
    """Smaller eps: wider sketches; never below, and few items over f + eps m."""
    tok = streams.tokens(spark, sf)
    m, hist, out = ordinal.length(tok), segments.histogram(tok), None
    for eps in (0.02, 0.005, 0.001):
        own = count_min.CountMin(eps, 0.01)
        error = measures.sketch_error(own.point(tok, own.cells(tok)), hist, eps, m)
        part = error.select(F.lit(eps).alias("eps"), F.lit(measures.sketch_words(own.d, own.w)).cast("long").alias("words"), "below", F.round(F.col("over_share") * F.col("items")).cast("long").alias("over"))
        out = part if out is None else out.unionByName(part)
    return out


@query
def sweep_sliding_state(spark, sf):
    """Counters after the stream: version 1 follows the window's items, version 3 stays under ceil(8 / eps)."""
    tok = streams.tokens(spark, sf)
    rows = []
    for eps in (0.2, 0.05):
        v1, v3 = (_slid(k, tok, eps, 3) for k in (frequencies.SlidingBasic, frequencies.SlidingEfficient))
        rows.append((eps, v1.state.count(), v3.state.count(), v3.size))
    return spark.createDataFrame(rows, "eps double, basic long, efficient long, most long")
