import pytest
from conftest import DATA, rows

from specres import queries as own

FEW = [
    "scale_int_events", "auto_scale_digits", "dft_small", "parseval_check", "quantize_grid", "layered_cost_small", "split_best_small", "beta_best_small", "beta_best_kernel", "cut_exact_best", "roundtrip_specres_w1", "roundtrip_specres_w4",
    "roundtrip_specres_w11", "roundtrip_sprintz_w7", "scan_value_range", "scan_time_range", "meta_aggregate_events", "q_join_asof", "q_fill_gaps_zero", "q_datasource_filter", "stream_frames_batch_equivalence", "stream_session_windows",
    "q_sql_functions", "q_unpack_table_function", "paper_table_averages", "paper_breakeven", "paper_average_gains", "paper_ablation_drop", "suffix_cost_curve", "roundtrip_specres_w12", "roundtrip_rows_mode", "stream_missing_values", "q_datasource_missing_values", "e13_files_exact",
    "q_join_right", "q_join_cross", "q_approximate", "q_maps", "q_sort_limit", "q_ratio_aggregate", "q_spectrum_function", "stream_stream_join", "paper_win_count",
]


@pytest.mark.parametrize("name", FEW)
def test_query_matches_sql(spark, duck, name):
    assert rows(own.QUERIES[name](spark, DATA).toPandas()) == rows(duck.execute(own.ORACLES[name]).df())


def test_flagship_loses_nothing(spark):
    got = own.flagship(spark, DATA).toPandas()
    assert len(got) and (got["differing"] == 0).all() and (got["ratio"] > 1).all()


def test_reported_averages_agree(spark):
    from specres.plans.measures import geo_means

    got = {r["codec"]: {c: round(100 * r[c]) for c in ("periodic", "overall")} for r in geo_means(own.reported(spark)).collect()}
    assert abs(got["specres"]["periodic"] - 657) <= 2 and abs(got["specres"]["overall"] - 615) <= 2 and abs(got["sprintz"]["overall"] - 564) <= 2


def test_rows_mode_is_lossless_in_one_shuffle(spark):
    from pyspark.sql import functions as F

    from specres.plans.engine import decode_frames, encode_blocks
    from specres.codecs import options_for
    from specres.plans.series import SeriesSpec, to_blocks

    events = spark.read.parquet(f"{DATA}/events.parquet")
    spec = SeriesSpec("event_type", ("event_id",), F.rint(F.col("value") * 100), n=100, k=2, mode="rows")
    frames = encode_blocks(to_blocks(events, spec), options_for("specres"))
    back = decode_frames(frames).select("series_id", F.explode("v").alias("v")).groupBy("series_id").agg(F.count("*"), F.sum("v"))
    want = events.groupBy("event_type").agg(F.count("*"), F.sum(F.rint(F.col("value") * 100).cast("long")))
    assert sorted(map(tuple, back.collect())) == sorted(map(tuple, want.collect()))


def test_scaling_keeps_what_does_not_fit(spark):
    from specres.functions.scaling import scale_to_int, unscale

    df = spark.createDataFrame([(1, 1.25), (2, 0.1 + 0.2), (3, float("nan")), (4, -0.0), (5, float("inf")), (6, None), (7, -3.5)], "id int, x double")
    got = {r["id"]: (r["v"], r["exception"]) for r in scale_to_int(df, "x", 2).collect()}
    assert got[1] == (125, None) and got[7] == (-350, None) and got[6] == (None, None) and got[2][0] is None and got[4][0] is None and got[5][1] == float("inf")
    back = {r["id"]: r["x"] for r in unscale(scale_to_int(df, "x", 2).drop("x"), exception="exception").collect()}
    assert back[1] == 1.25 and back[2] == 0.1 + 0.2 and str(back[4]) == "-0.0"


def test_gap_methods(spark):
    from specres.operators import fill_gaps

    df = spark.createDataFrame([("a", 0, 10.0), ("a", 4, 30.0)], "s string, t long, v double")
    for method, want in (("null", [10, None, None, None, 30]), ("zero", [10, 0, 0, 0, 30]), ("last", [10, 10, 10, 10, 30]), ("linear", [10, 15, 20, 25, 30])):
        assert [r["v"] for r in fill_gaps(df, "s", "t", "v", method=method).orderBy("t").collect()] == want


def test_stress_and_ablation_behave(spark):
    got = own.QUERIES["e6_ablation"](spark, DATA).toPandas()
    one = got[got["workload"] == "W1"].set_index("codec")["change"]
    assert one["specres"] == 0 and one["bitpack"] < 0


def test_break_even_with_reported_numbers(spark):
    from pyspark.sql import functions as F

    from specres.plans.measures import break_even

    b = spark.range(1).select(*[x.alias(k) for k, x in break_even(F.lit(6.15), F.lit(5.64), F.lit(144.0), F.lit(547.0)).items()]).first()
    assert abs(b["saved_gb"] - 14.7) < 0.1 and abs(b["saved_usd_month"] - 0.44) < 0.01 and b["days"] < 2


def test_high_and_low_parts_of_large_values(spark):
    from pyspark.sql import functions as F

    from specres.functions.columns import high_part, low_part

    values = [2**60 + 12345, -(2**62) + 7, 2**53 + 1, -1, 0]
    df = spark.createDataFrame([(v,) for v in values], "r long").select("r", high_part("r", F.lit(3)).alias("high"), low_part("r", F.lit(3)).alias("low"))
    assert {r["r"]: (r["high"], r["low"]) for r in df.collect()} == {v: (abs(v) >> 3, abs(v) & 7) for v in values}


def test_rows_mode_keeps_places_over_partitions(spark):
    from pyspark.sql import functions as F

    from specres.plans.engine import decode_blocks, encode_blocks
    from specres.codecs import options_for
    from specres.plans.series import SeriesSpec, to_blocks

    rows_ = [(f"s{i % 3}" if i % 3 else None, i, None if i % 11 == 5 else i * i) for i in range(5000)]
    df = spark.createDataFrame(rows_, "s string, at long, v long").repartition(7)
    got = decode_blocks(encode_blocks(to_blocks(df, SeriesSpec("s", ("at",), "v", n=64, mode="rows")), options_for("specres")))
    want, place = set(), {}
    for s, _, v in rows_:
        want.add((s, place.setdefault(s, 0), v))
        place[s] += 1
    assert {(r["series_id"], r["pos"], r["v"]) for r in got.collect()} == want and got.count() == 5000


def test_no_local_folder_on_a_cluster():
    from types import SimpleNamespace

    from specres.sources.tables import scratch_root

    conf = SimpleNamespace(get=lambda key, default: default)
    with pytest.raises(ValueError):
        scratch_root(SimpleNamespace(conf=conf, sparkContext=SimpleNamespace(master="spark://far:7077")))


def test_level_curve_is_narrow_and_agrees_with_the_rows(spark):
    from pyspark.sql import functions as F

    from specres.plans import sqlpath as sq

    blocks = own.small_blocks(spark, DATA)
    got = sq.beta_curve_df(blocks)
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Join" not in plan
    grid = sq.quantise_grid(sq.dft_df(blocks))
    freq = sq.best_split_df(sq.split_curve_df(sq.components_df(grid))).groupBy("block_no", "beta").agg(F.sum("bits").alias("bits_freq"))
    want = freq.join(sq.error_energy_df(grid).select("block_no", "beta", "cut"), ["block_no", "beta"])
    assert rows(got.select("block_no", "beta", "bits_freq", "cut").toPandas()) == rows(want.toPandas()) and got.count() == 5 * blocks.count()


def flat_blocks(monkeypatch, spark):
    """The experiments' blocks replaced by zeros and a tone: zeros have no coefficients at all."""
    from specres.plans import experiments as ex

    tone = [round(1000 * __import__("math").sin(i / 5)) for i in range(64)]
    made = spark.createDataFrame([("W1|a", 0, [0] * 64), ("W2|b", 0, tone)], "series_id string, block_no long, v array<long>")
    monkeypatch.setattr(ex, "all_blocks", lambda *_: made)
    return ex


def test_split_presets_without_coefficients(spark, monkeypatch):
    got = flat_blocks(monkeypatch, spark).e3_split_presets(spark, DATA).collect()
    assert len(got) == 22 and all((r["auto_gain"] is None) == (r["workload"] == "W1") for r in got)
    assert all(r["bits"] >= r["auto_bits"] > 0 for r in got if r["workload"] == "W2")


def test_spectrum_profile_without_bins_on_a_side(spark, monkeypatch):
    got = {(r["workload"], r["side"]): r for r in flat_blocks(monkeypatch, spark).e11_spectrum_profile(spark, DATA).collect()}
    assert len(got) == 4 and sum(got["W1", side]["bins"] for side in ("left", "right")) == 33
    assert any(r["bins"] == 0 for r in got.values())
    assert all((r["zero_share"] is None) == (r["bins"] == 0) and (r["mean_bits"] is None) == (r["bins"] == 0) for r in got.values())


def test_level_curve_by_workload(spark, monkeypatch):
    ex = flat_blocks(monkeypatch, spark)
    got = {(r["workload"], r["beta"]): r for r in ex.e5_level_curve(spark, DATA).collect()}
    assert len(got) == 32 and all(got["W1", b]["kept"] == 0 and got["W1", b]["sigma"] == 0 for b in range(0, 32, 2))
    kept = [got["W2", b]["kept"] for b in range(0, 32, 2)]
    assert kept == sorted(kept, reverse=True) and kept[0] > 0 == kept[-1]
    assert sorted(map(tuple, ex.e10_kept_coefficients(spark, DATA).collect())) == sorted((r["workload"], r["beta"], r["kept"], r["sigma"]) for r in got.values())


def test_spectrum_function_rounds_as_the_columns_do(spark, duck, monkeypatch):
    # 7.4996 is 7 if rounded at once; snapped to three decimals it is 7.5, and half to even makes that 8
    import numpy as np

    from specres.functions.register import register_functions

    found = next(v for v in (np.random.default_rng(k).integers(0, 20000, 64) for k in range(20000)) if any(0.4995 < x % 2 - 1 < 0.5 for x in np.fft.rfft(v).real))
    monkeypatch.setattr(own, "small_blocks", lambda *_: spark.createDataFrame([(0, found.tolist())], "block_no long, v array<long>"))
    register_functions(spark)
    got = {r["j"]: (r["re"], r["im"]) for r in own.QUERIES["q_spectrum_function"](spark, DATA).collect()}
    f = np.fft.rfft(found)
    snapped = [(int(np.rint(np.rint(c.real * 1000) / 1000)), int(np.rint(np.rint(c.imag * 1000) / 1000))) for c in f]
    assert [got[j] for j in range(33)] == snapped and any(a != int(np.rint(c.real)) for (a, _), c in zip(snapped, f, strict=True))


def test_sizes_and_picks_without_payloads(spark):
    from pyspark.sql import functions as F

    from specres.plans import experiments as ex
    from specres.plans.workloads import all_blocks

    blocks = all_blocks(spark, DATA, ("W3", "W6", "W12"))
    blocks = blocks.withColumn("nulls", F.when(F.col("block_no") % 2 == 0, F.array(F.lit(0), F.lit(2))).otherwise(F.col("nulls")))
    columns = ["series_id", "block_no", "codec", "bits_raw", "bits_total"]
    frames = ex.compare(blocks, ex.COMPARED).select(*columns)
    assert rows(ex.compare_sizes(blocks, ex.COMPARED).select(*columns).toPandas()) == rows(frames.toPandas())
    assert rows(ex.choose_codec(blocks, ex.COMPARED).toPandas()) == rows(ex._least_bits(ex._sampled(frames, 0.02)).toPandas())


def test_crossover_and_spike_read_the_events(spark):
    import numpy as np

    from specres.codecs import encode_batch, options_for
    from specres.kernels.frequency import layered_cost, ranked_cost
    from specres.kernels.bits import bit_length
    from specres.plans.workloads import blocks_of

    got = {round(100 * r["swapped"]): r for r in own.QUERIES["e8_crossover"](spark, DATA).collect()}
    blocks = [-np.sort(-np.abs(np.array(r["v"]))) for r in blocks_of(spark, DATA, "W7", 256).collect()]
    assert sorted(got) == list(range(0, 101, 5)) and got[0]["waste"] == 0 < got[50]["waste"]
    assert got[0]["layered_bits"] == sum(layered_cost(x) for x in blocks) and {r["ranked_bits"] for r in got.values()} == {sum(int(ranked_cost(bit_length(x[None, :]), len(x))[0]) for x in blocks)}
    want = 0
    for r in blocks_of(spark, DATA, "W7", 1024).collect():
        x = np.full((1, r["n"]), min(r["v"]))
        x[0, int(np.argmax(r["v"]))] = max(r["v"])
        want += 8 * len(encode_batch(x, options_for("specres"))[0].payload)
    spike = {r["mode"]: r["bits"] for r in own.QUERIES["k28_spike"](spark, DATA).collect()}
    assert spike["search"] == want < spike["spectrum"]
