"""Behaviour on planted coupled data, streaming against batch, and merged histograms."""

import tempfile

import numpy as np
import pytest
from pyspark.sql import functions as F

from roadstate.config import HOURLY
from roadstate.operators import network as N
from roadstate.operators import states as S
from roadstate.operators import timeline as L
from roadstate.plans import experiments as E
from roadstate.plans.modelq import planted_model
from roadstate.sources import synth
from roadstate.sources import tables as T
from roadstate.streaming import online

P = HOURLY.but(k_mix_max=3, s_max=3, folds=5, lam=0.9, min_costs=0)


@pytest.fixture(scope="module")
def planted(spark):
    return synth.coupled(spark, periods=30, copy=0.95, blank=0.2)


def test_coupled_beats_independent_beats_slot_mean(spark, planted):
    records, ring, _ = planted
    series = E.series_of(records, P)
    found = E.fit(series, P, (0, 19), (20, 29))
    # the planted chain has no daily pattern, so states are formed from the mixture alone
    model = found.model.withColumn("outputs", F.array(F.array(F.lit(1.0), F.lit(0.0)), F.array(F.lit(0.0), F.lit(1.0))))
    model = model.withColumn("mu", F.array(F.lit(20.0), F.lit(80.0))).withColumn("var", F.array(F.lit(16.0), F.lit(100.0))).withColumn("slot_state", F.transform("slot_state", lambda _: F.lit(0)))
    from roadstate.operators import beliefs as B

    found.model, found.beliefs = model, B.estimate(series, model, P.eps)
    loss = {}
    for order in (0, 1):
        for mode in ("exact", "additive"):
            rows = E.predict(found, N.nth_order(ring, order), P, (0, 19), (20, 29), mode)
            r = E.losses(rows).first()
            loss[order, mode], loss["x1"], loss["x2"] = r["model"], r["x1"], r["x2"]
    assert loss[1, "exact"] < 0.6 * loss[0, "exact"] and loss[0, "exact"] < loss["x1"]
    assert loss[1, "additive"] < 0.8 * loss[0, "additive"] and loss["x2"] == pytest.approx(loss[0, "exact"])


def test_monthly_histograms_merge_to_the_whole(spark, sf):
    x = L.sparse_series(L.assign(T.event_costs(spark, sf), HOURLY), HOURLY)
    whole = {(r["edge_id"], r["slot"]): (r["n"], r["hist"]) for r in L.compact(x).collect()}
    halves = L.compact(x.where("period_id < 15")).unionByName(L.compact(x.where("period_id >= 15")))
    merged = {(r["edge_id"], r["slot"]): (r["n"], r["hist"]) for r in L.compact(halves).collect()}
    assert whole == merged


def test_learned_model_is_well_formed(spark, sf):
    x = L.sparse_series(L.assign(T.event_costs(spark, sf), HOURLY), HOURLY)
    for r in S.formulate(L.compact(x), HOURLY.but(k_mix_max=3, s_max=4, folds=4)).collect():
        assert sum(r["m"]) == pytest.approx(1) and list(r["mu"]) == sorted(r["mu"])
        assert len(r["points"]) == 24 and max(r["slot_state"]) == len(r["outputs"]) - 1
        assert np.array(r["outputs"]).sum(1) == pytest.approx(np.ones(len(r["outputs"])))


KEY = lambda d: sorted((r["edge_id"], r["window"]["start"], r["state"], round(r["ll"], 6), r["n"]) for r in d.collect())


def streamed(spark, folder, model, name):
    rows = online.window_evidence(online.attach_outputs(online.read_costs(spark, f"{folder}/in", 1), model), HOURLY)
    q = rows.writeStream.outputMode("append").format("memory").queryName(name).option("checkpointLocation", f"{folder}/c").trigger(availableNow=True).start()
    q.awaitTermination()
    return KEY(spark.table(name)), online.late_rows(q)


def test_stream_equals_batch(spark, sf):
    folder, model = tempfile.mkdtemp(), planted_model(spark)
    online.day_files(spark, sf, f"{folder}/in")
    got, late = streamed(spark, folder, model, "evidence")
    assert got == KEY(online.window_evidence(online.attach_outputs(T.event_costs(spark, sf), model), HOURLY)) and late == 0


def test_late_records_are_left_out_and_counted(spark, sf):
    folder, model = tempfile.mkdtemp(), planted_model(spark)
    e = T.events(spark, sf).select("event_id", F.col("ts").cast("timestamp_ntz").alias("ts"), "user_id", "event_type", "value", "props")
    late = (F.col("event_id") % 100 == 7) & (F.col("ts") < F.lit("2024-01-11").cast("timestamp_ntz"))
    online.deal_files(e.where(~late), f"{folder}/in", online.CUTS)
    e.where(late).coalesce(1).write.mode("append").parquet(f"{folder}/in")
    spark.sql(online.LAST_RECORD).write.mode("append").parquet(f"{folder}/in")
    got, dropped = streamed(spark, folder, model, "late_evidence")
    on_time = T.event_costs(spark, sf).join(e.where(late).select(F.col("event_id").alias("rec_id")), "rec_id", "left_anti")
    assert got == KEY(online.window_evidence(online.attach_outputs(on_time, model), HOURLY))
    assert dropped == 2 * e.where(late).count() > 0  # two states a record


def test_online_weights_are_idempotent(spark, sf):
    from roadstate.plans.modelq import planted_table

    folder, model = tempfile.mkdtemp(), planted_model(spark)
    table = planted_table(spark, sf, 0, "exact")
    batch = online.window_evidence(online.attach_outputs(T.event_costs(spark, sf), model), HOURLY).where("window.start < '2024-01-04'").cache()
    run = online.on_batch(model, table, HOURLY, f"{folder}/w")
    read = lambda: sorted((r["target_interval"], r["edge_id"], round(r["expected_cost"], 9)) for r in spark.read.parquet(f"{folder}/w").collect())
    run(batch, 0)
    once = read()
    run(batch, 0)
    assert read() == once and len({t for t, *_ in once}) * 80 == len(once)
    run(batch.where("window.start >= '2024-01-10'"), 1)
    assert read() == once  # an empty batch


def test_flagship_runs(spark, sf):
    import __spark_entry__

    r = __spark_entry__.entry(spark).collect()
    assert r and all(x["expected_cost"] > 0 and x["cost_variance"] > 0 for x in r)
