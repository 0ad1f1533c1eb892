"""Versioned state under Structured Streaming."""

import uuid

import pytest

from freqstream import workloads
from freqstream.session import materialize, scope, scratch_dir, table
from freqstream.streaming import keyed, minibatches


def test_replay_of_a_committed_batch_changes_nothing(spark, sf):
    root = f"{scratch_dir(spark)}/state-{uuid.uuid4().hex}"
    update = minibatches.frequency_updater(spark, root, 0.01, "event_type")
    events = table(spark, sf, "events")
    update(events.where("event_id < 500"), 0)
    update(events.where("event_id >= 500"), 1)
    update(events.where("event_id >= 500"), 1)
    store = minibatches.VersionedState(spark, root)
    state, m = store.read(store.versions()[-1])
    assert m == 1000 and store.versions() == [0, 1]
    assert sum(r["est"] for r in state.collect()) == 1000


def folders(spark, path):
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    fs = p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    return sorted(s.getPath().getName() for s in fs.listStatus(p)) if fs.exists(p) else []


def test_old_versions_and_scratch_go(spark):
    """After 20 minibatches two versions are left, and no table that a minibatch wrote on its way."""
    root = f"{scratch_dir(spark)}/state-{uuid.uuid4().hex}"
    before = folders(spark, f"{scratch_dir(spark)}/tables")
    whole, sliding = (f(spark, f"{root}-{name}", *rest) for name, f, rest in (("whole", minibatches.frequency_updater, (0.1,)), ("sliding", minibatches.sliding_updater, (0.5, 30, ["id"]))))
    for i in range(20):
        batch = spark.createDataFrame([(10 * i + k, None if k == 0 else k % 3) for k in range(10)], "id long, item long")
        whole(batch, i)
        if i < 6:
            sliding(batch, i)
    assert folders(spark, f"{root}-whole") == ["v=18", "v=19"] and folders(spark, f"{root}-sliding") == ["v=4", "v=5"]
    assert folders(spark, f"{scratch_dir(spark)}/tables") == before
    state, m = minibatches.VersionedState(spark, f"{root}-whole").read(19)
    assert m == 200 and {r["item"]: r["est"] for r in state.collect()} == {None: 20, 0: 60, 1: 60, 2: 60}
    assert minibatches.VersionedState(spark, f"{root}-sliding").read(5)[1] == 60


def test_empty_minibatches(spark):
    root = f"{scratch_dir(spark)}/state-{uuid.uuid4().hex}"
    update = minibatches.sliding_updater(spark, root, 0.5, 30, ["id"])
    update(spark.createDataFrame([], "id long, item long"), 0)
    update(spark.createDataFrame([(1, 7)], "id long, item long"), 1)
    update(spark.createDataFrame([], "id long, item long"), 2)
    state, t = minibatches.VersionedState(spark, root).read(2)
    assert t == 1 and [r["item"] for r in state.collect()] == [7]


def test_scope_deletes_what_it_wrote(spark):
    before = folders(spark, f"{scratch_dir(spark)}/tables")
    with scope(spark) as keep:
        materialize(spark.range(3), "gone")
        with scope(spark) as inner:
            kept, path = materialize(spark.range(4), "kept")
            inner(path)
        keep(path)
    assert kept.count() == 4
    assert [n for n in folders(spark, f"{scratch_dir(spark)}/tables") if n not in before] == [path.rsplit("/", 1)[1]]


def test_no_private_folder_on_a_cluster():
    class Unset:
        def get(self, key, default=None):
            return default

    class Elsewhere:
        master = "spark://host:7077"

        def getConf(self):
            return Unset()

    class Session:
        conf, sparkContext = Unset(), Elsewhere()

    with pytest.raises(ValueError, match="checkpoint"):
        scratch_dir(Session())


def test_sliding_stream(spark, sf):
    assert all(r["f"] - 25 <= r["est"] <= r["f"] for r in workloads.queries()["op_stream_sliding"](spark, sf).collect())


def test_keyed_state_counts_nulls_and_starts_anew(spark):
    """Item 1 is away for a whole window and comes back; null is an item."""
    root = f"{scratch_dir(spark)}/keyed-{uuid.uuid4().hex}"
    rows = [(p, 1 if p <= 6 or p > 40 else None if p % 2 else 2) for p in range(1, 47)]
    for part in (rows[:23], rows[23:]):
        spark.createDataFrame(part, "pos long, item long").coalesce(1).write.mode("append").parquet(f"{root}-in")
    stream = spark.readStream.schema("pos long, item long").option("maxFilesPerTrigger", 1).parquet(f"{root}-in")
    changed = keyed.counters(stream, 2, 20).writeStream.outputMode("update").foreachBatch(lambda b, _: b.write.mode("append").parquet(f"{root}-out"))
    changed.option("checkpointLocation", f"{root}-checkpoint").trigger(availableNow=True).start().awaitTermination()
    got = {r["item"]: r["est"] for r in keyed.estimates(spark.read.parquet(f"{root}-out"), 2, 20, 46).collect()}
    assert got.keys() == {1, 2, None}
    assert got[1] == 4 and all(3 <= got[x] <= 7 for x in (2, None))


def test_counted_source_releases_the_whole_table(spark, tmp_path):
    """103 events with gaps between their ids, over four minibatches that do not divide them; an event and a user without id."""
    ids = [(3 * i, i * i if i else None) for i in range(102)] + [(None, 5)]
    spark.createDataFrame(ids, "event_id long, user_id long").write.parquet(f"{tmp_path}/events.parquet")
    got = {r["item"]: r["est"] for r in workloads.queries()["op_stream_rate"](spark, str(tmp_path)).collect()}
    items = [None if u is None else u % 7 for _, u in ids]
    assert got == {x: items.count(x) for x in set(items)}
