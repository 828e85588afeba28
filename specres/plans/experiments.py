"""The reference's experiments on the workloads: codec comparison, sweeps, ablations, stress, order, diagnosis.

Each takes (spark, sf_dir) and gives a small table; every one covers all blocks of the workloads it names.
Sweeps evaluate all presets of a knob in one pass over the blocks.
"""

from __future__ import annotations

import time
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from specres.codecs import baselines, options_for, size_batch
from specres.kernels import spectral as sp
from specres.kernels.frame import EncodeOptions
from specres.plans import measures as ms
from specres.plans.engine import by_length, decode_frames, encode_blocks
from specres.plans.series import rows_to_blocks
from specres.plans.workloads import TEN, WORKLOADS, all_blocks, blocks_of, labelled
from specres.sources.tables import scratch_root, stage

COMPARED = ("specres", "sprintz", "window_ref", "buff", "incumbent_delta", "hire", "lz4", "zstd")
ABLATIONS = ("specres", "ranked", "bitpack", "layered_only", "sparse_only")
PRESET_SPLITS = tuple(i / 10 for i in range(11))
PRESET_CUTS = (6, 8, 10, 12, 14, 16)
PRESET_LEVELS = (4, 8, 12, 16, 20, 24)
DRIFTS = tuple(i / 10 for i in range(11))
_KEPT: dict[tuple, DataFrame] = {}


def _once(spark: SparkSession, sf_dir: str, name: str, make) -> DataFrame:
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _KEPT:
        _KEPT[key] = stage(make(), name)
    return _KEPT[key]


def compare(blocks: DataFrame, codecs: tuple[str, ...]) -> DataFrame:
    """Frames (without payloads) of every block by every codec, from one read of the blocks."""
    many = tuple(options_for(c, verify=False) for c in codecs)
    return encode_blocks(blocks, many[0], many, with_payload=False)


def compare_sizes(blocks: DataFrame, codecs: tuple[str, ...]) -> DataFrame:
    """``series_id, block_no, codec, bits_raw, bits_total`` as ``compare`` has them, without writing payloads where the codec can tell its size."""
    many = tuple(options_for(c, verify=False) for c in codecs)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rows, x in by_length(batch.column("v")):
                fixed = [batch.column(c).take(pa.array(rows)) for c in ("series_id", "block_no")]
                missing = 32 * batch.column("missing").take(pa.array(rows)).to_numpy().astype(np.int64)
                for o in many:
                    size = np.concatenate([size_batch(x[at : at + 128], o) for at in range(0, len(x), 128)])  # what fits a cache
                    yield pa.RecordBatch.from_arrays([*fixed, pa.array([o.codec] * len(x)), pa.array(np.full(len(x), 64 * x.shape[1])), pa.array(8 * size + missing)], names=["series_id", "block_no", "codec", "bits_raw", "bits_total"])

    missing = F.greatest(F.size("nulls"), F.lit(0)).alias("missing")
    return blocks.select("series_id", "block_no", "v", missing).mapInArrow(run, "series_id string, block_no long, codec string, bits_raw long, bits_total long")


def compared(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _once(spark, sf_dir, "compared", lambda: labelled(compare(all_blocks(spark, sf_dir), COMPARED)).drop("payload"))


def e1_ratio_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ratio and rank of each codec on each workload."""
    return ms.ranked_ratios(ms.compression_ratio(compared(spark, sf_dir), "workload", "category", "codec"))


def e1_geo_means(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ms.geo_means(e1_ratio_matrix(spark, sf_dir))


def e1_wins(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ms.win_count(e1_ratio_matrix(spark, sf_dir))


def e1_average_gains(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Gain over the runner-up on the averages over periodic, aperiodic and all workloads."""
    return ms.average_gains(e1_geo_means(spark, sf_dir))


def e1_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    return e1_ratio_matrix(spark, sf_dir).groupBy("codec").pivot("workload", list(TEN)).agg(F.first("ratio"))


def e1_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = compared(spark, sf_dir)
    return c.rollup("codec", "category", "workload").agg(F.grouping_id().alias("gid"), (F.sum("bits_raw") / F.sum("bits_total")).alias("ratio"))


def e2_throughput(spark: SparkSession, sf_dir: str) -> DataFrame:
    """MiB/s of one core, encoding and decoding."""
    many = tuple(options_for(c, verify=False) for c in COMPARED)
    # batches of many blocks of one length, as large tables have them: rows of one length next to each other
    blocks = stage(all_blocks(spark, sf_dir).repartitionByRange(max(1, spark.sparkContext.defaultParallelism // 2), "n").sortWithinPartitions("n"), "e2-blocks")
    frames = stage(encode_blocks(blocks, many[0], many), "e2")
    enc = ms.throughput(frames, "codec").withColumnRenamed("mib_per_s", "encode_mib_s")
    back = decode_frames(frames).withColumn("bits_raw", F.size("v").cast("long") * 64)
    dec = ms.throughput(back, "codec").withColumnRenamed("mib_per_s", "decode_mib_s")
    return enc.join(dec, "codec").withColumn("decode_over_encode", F.col("decode_mib_s") / F.col("encode_mib_s"))


def e3_split_presets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Frequency bits at preset splits against the best split, by workload; no gain where the best takes no bits."""
    s = labelled(ms.split_tradeoff(all_blocks(spark, sf_dir), PRESET_SPLITS))
    return s.groupBy("workload", "split").agg(F.sum("bits").alias("bits"), F.sum("best_bits").alias("auto_bits")).withColumn("auto_gain", F.try_divide("bits", "auto_bits") - 1)


def e4_cut_curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exact residual bits of every cut, by workload; the model's and the exact best are marked."""
    c = labelled(ms.cut_tradeoff(all_blocks(spark, sf_dir)))
    exact = F.min("bits").over(Window.partitionBy("series_id", "block_no"))
    c = c.withColumn("best_bits", exact)
    return c.groupBy("workload", "cut").agg(F.sum("bits").alias("bits"), F.sum(F.when(F.col("cut") == F.col("model_cut"), F.col("bits"))).alias("model_bits"), F.sum(F.when(F.col("bits") == F.col("best_bits"), 1).otherwise(0)).alias("times_best"), F.sum(F.when(F.col("cut") == F.col("model_cut"), 1).otherwise(0)).alias("times_model"))


def e4_cut_presets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _presets(spark, sf_dir, "cut", PRESET_CUTS, ("model", "exact"))


def e5_level_curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Coefficients that stay, residual deviation and estimated bits by level: one falls, the other rises."""
    t = labelled(ms.level_tradeoff(all_blocks(spark, sf_dir)))
    return t.groupBy("workload", "beta").agg(F.sum("kept").alias("kept"), F.avg("sigma").alias("sigma"), F.sum("bits_freq").alias("bits_freq"), F.sum("bits_resid").alias("bits_resid"), F.sum(F.col("bits_freq") + F.col("bits_resid")).alias("bits_total"))


def e5_level_presets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _presets(spark, sf_dir, "beta", PRESET_LEVELS, ("auto",))


def preset_sweep(blocks: DataFrame, knob: str, values: tuple) -> DataFrame:
    """Frames of all blocks at each value of a knob; ``codec`` names the value."""
    out = []
    options = [(str(v), EncodeOptions(**{knob: v}, verify=False)) for v in values]

    def tagged(frames: DataFrame, name: str) -> DataFrame:
        return frames.withColumn("setting", F.lit(name))

    for name, o in options:
        out.append(tagged(encode_blocks(blocks, o, with_payload=False), name))
    total = out[0]
    for one in out[1:]:
        total = total.unionByName(one)
    return total


def _presets(spark: SparkSession, sf_dir: str, knob: str, presets: tuple, auto: tuple[str, ...]) -> DataFrame:
    frames = labelled(preset_sweep(all_blocks(spark, sf_dir), knob, (*presets, *auto)))
    ratio = ms.compression_ratio(frames, "workload", "category", "setting")
    return ratio.groupBy("setting").agg(F.exp(F.avg(F.ln("ratio"))).alias("geo_ratio"), F.min("ratio").alias("least"), F.max("ratio").alias("most"))


def e5_search_variants(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exhaustive search of the model, a search that stops at the first rise, and a search of actual bits."""
    blocks = all_blocks(spark, sf_dir)
    out = None
    for name, o in (("exhaustive", EncodeOptions(verify=False)), ("local", EncodeOptions(search="local", verify=False)), ("actual", EncodeOptions(objective="actual", cut="exact", verify=False))):
        one = labelled(encode_blocks(blocks, o, with_payload=False)).withColumn("search", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return ms.compression_ratio(out, "workload", "search")


def e6_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ratio with a part of the codec replaced, and the drop against the whole."""
    frames = labelled(compare(all_blocks(spark, sf_dir), ABLATIONS))
    ratio = ms.compression_ratio(frames, "workload", "codec")
    whole = ratio.where("codec = 'specres'").select("workload", F.col("ratio").alias("whole"))
    return ratio.join(whole, "workload").select("workload", "codec", "ratio", (F.col("ratio") / F.col("whole") - 1).alias("change"))


def e6_average_drop(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ablations' geometric means over all workloads and their drop against the whole codec."""
    mean = e6_ablation(spark, sf_dir).groupBy("codec").agg(F.exp(F.avg(F.ln("ratio"))).alias("mean_ratio"), F.exp(F.avg(F.ln(F.col("change") + 1))).alias("kept"))
    return mean.select("codec", "mean_ratio", (F.col("kept") - 1).alias("drop"))


def preset_gap(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of the cut and the level: the preset of the best mean ratio, the automatic choice's, and its gain over that preset."""
    out = None
    for knob, swept, auto in (("cut", e4_cut_presets, "model"), ("beta", e5_level_presets, "auto")):
        t = swept(spark, sf_dir)
        g = t.agg(F.max(F.when(~F.col("setting").isin("auto", "model", "exact"), F.struct("geo_ratio", "setting"))).alias("best"), F.max(F.when(F.col("setting") == auto, F.col("geo_ratio"))).alias("auto_ratio"))
        one = g.select(F.lit(knob).alias("knob"), F.col("best.setting").alias("best_preset"), F.col("best.geo_ratio").alias("preset_ratio"), "auto_ratio", (F.col("auto_ratio") / F.col("best.geo_ratio") - 1).alias("gap"))
        out = one if out is None else out.unionByName(one)
    return out


def stress_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Blocks of a tone that drifts in wavelength, amplitude or phase, in eleven strengths, on the events' values as noise."""
    noise = blocks_of(spark, sf_dir, "W7").select("block_no", "series_id", F.posexplode("v").alias("i", "noise"))
    kinds = F.explode(F.array(*[F.lit(k) for k in ("stretch", "decay", "shift")])).alias("kind")
    cases = noise.select("*", kinds).select("*", F.explode(F.array(*[F.lit(x) for x in DRIFTS])).alias("drift"))
    i, drift = F.col("i"), F.col("drift")
    phase = i + F.when(F.col("kind") == "stretch", drift * i * i / 8192).otherwise(0.0)
    jump = F.when((F.col("kind") == "shift") & ((F.floor(i / 128) * 2654435761) % 1000 < 1000 * drift), 32.0).otherwise(0.0)
    size = F.when(F.col("kind") == "decay", F.exp(-drift * i / 2048)).otherwise(1.0)
    tone = lambda p: F.sin(2 * F.pi() * (phase + jump) / p)
    v = F.rint(size * (50000 * tone(64) + 8000 * tone(16)) + F.col("noise") / 100)
    rows = cases.select(F.concat_ws("|", "kind", "drift", "series_id", F.col("block_no").cast("string")).alias("series_id"), i.cast("long").alias("pos"), v.cast("long").alias("v"))
    return rows_to_blocks(rows, 2048)


def e7_stress(spark: SparkSession, sf_dir: str) -> DataFrame:
    frames = compare(stress_blocks(spark, sf_dir), COMPARED)
    named = frames.withColumn("kind", F.substring_index("series_id", "|", 1)).withColumn("drift", F.substring_index(F.substring_index("series_id", "|", 2), "|", -1).cast("double"))
    return ms.compression_ratio(named, "kind", "drift", "codec").select("kind", "drift", "codec", "ratio")


def e8_waste(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Share of the layered payload that out-of-order coefficients waste, by workload."""
    return labelled(_diagnosed(spark, sf_dir)).groupBy("workload").agg(F.avg("waste").alias("waste"), F.max("waste").alias("most"))


def e8_crossover(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Where disorder makes ranked packing cheaper than layered: the events' blocks, sorted to fall and disordered step by step."""
    c = ms.waste_crossover(blocks_of(spark, sf_dir, "W7", 256)).groupBy("swapped")
    return c.agg((F.sum("wasted") / F.sum("payload")).alias("waste"), F.sum("layered_bits").alias("layered_bits"), F.sum("ranked_bits").alias("ranked_bits"))


def _diagnosed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _once(spark, sf_dir, "diagnosed", lambda: ms.diagnostics(all_blocks(spark, sf_dir)))


def e9_assumptions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean and lag-1 correlation of the quantisation error with the 95 % band of white noise, predicted over true deviation, coverage of the cut."""
    g = labelled(_diagnosed(spark, sf_dir)).where("n >= 64").groupBy("workload")
    student = lambda c: F.avg(c) / (F.stddev_samp(c) / F.sqrt(F.count(c)))  # noqa: E731  of the blocks' values against a mean of 0
    return g.agg(
        F.count("*").alias("blocks"), student("error_mean_norm").alias("t_error_mean"), student("error_acf1").alias("t_error_acf1"),
        F.avg("error_mean_norm").alias("error_mean"), F.avg("error_acf1").alias("error_acf1"), F.avg(1.96 / F.sqrt(F.col("n") / 2)).alias("band"),
        (F.sqrt(F.avg(F.col("sigma_predicted") ** 2)) / F.sqrt(F.avg(F.col("sigma_true") ** 2))).alias("sigma_ratio"), F.avg("coverage").alias("coverage"),
    )


def e10_kept_coefficients(spark: SparkSession, sf_dir: str) -> DataFrame:
    return e5_level_curve(spark, sf_dir).select("workload", "beta", "kept", "sigma")


def e11_residual_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return labelled(ms.residual_histogram(all_blocks(spark, sf_dir))).groupBy("workload", "bits").agg(F.sum("values").alias("values"))


def e11_spectrum_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Zeros and mean bit length left and right of the chosen splits, by workload; none of a side without bins."""
    p = labelled(ms.spectrum_profile(all_blocks(spark, sf_dir))).groupBy("workload", "side").agg(F.sum("bins").alias("bins"), F.sum("zeros").alias("zeros"), F.sum("bits").alias("bits"))
    return p.withColumn("zero_share", F.try_divide("zeros", "bins")).withColumn("mean_bits", F.try_divide("bits", "bins"))


def e12_break_even(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Money of our codec against the grouped delta coder, with measured ratios and speeds."""
    r = e1_geo_means(spark, sf_dir).select("codec", F.col("overall").alias("ratio"))
    s = ms.throughput(compared(spark, sf_dir), "codec")
    both = r.join(s, "codec")
    ours, rival = both.where("codec = 'specres'"), both.where("codec = 'sprintz'").select(F.col("ratio").alias("rival_ratio"), F.col("mib_per_s").alias("rival_mib_per_s"))
    met = ours.crossJoin(rival)  # one row each
    b = ms.break_even(F.col("ratio"), F.col("rival_ratio"), F.col("mib_per_s"), F.col("rival_mib_per_s"))
    return met.select("ratio", "rival_ratio", "mib_per_s", "rival_mib_per_s", *[x.alias(k) for k, x in b.items()])


def e14_decomposition(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of W1's first blocks of each series: value, approximation by the coded spectrum, and residual, point by point."""

    def kernel(x: np.ndarray) -> dict:
        from specres.kernels.search import search

        n = x.shape[1]
        c = search(sp.dft(x), n)
        _, _, r = sp.decompose(x, c.beta)
        return {"row": np.repeat(np.arange(len(x)), n), "i": np.tile(np.arange(n), len(x)), "v": x.ravel(), "approximation": (x - r).ravel(), "residual": r.ravel()}

    return ms.per_block(blocks_of(spark, sf_dir, "W1").where("block_no = 0"), kernel, "i long, v long, approximation long, residual long")


def choose_codec(blocks: DataFrame, codecs: tuple[str, ...], share: float = 0.02, least: int = 1) -> DataFrame:
    """``series_id, codec``: the codec of fewest bits on a hash sample of each series' blocks, ``least`` at least."""
    return _least_bits(compare_sizes(_sampled(blocks, share), codecs))


def _sampled(rows: DataFrame, share: float) -> DataFrame:
    """The rows (blocks, or frames) of the hash sample."""
    ranked = rows.withColumn("_h", F.pmod(F.xxhash64("series_id", "block_no"), F.lit(1_000_000)))
    first = ranked.groupBy("series_id").agg(F.min("_h").alias("_first"))
    return ranked.join(first, "series_id").where((F.col("_h") < share * 1_000_000) | (F.col("_h") == F.col("_first"))).drop("_h", "_first")


def _least_bits(frames: DataFrame) -> DataFrame:
    bits = frames.groupBy("series_id", "codec").agg(F.sum("bits_total").alias("bits"))
    return bits.groupBy("series_id").agg(F.min(F.struct("bits", "codec")).alias("x")).select("series_id", "x.codec")


def e15_picker(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bits with the codec picked on a sample, with the best codec of each series, and with ours alone."""
    rest = tuple(w for w in WORKLOADS if w not in TEN)
    # blocks of one length next to each other: texts end in blocks of any length, and few of one length would be measured at once
    tasks = max(4 * spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    near = lambda b: b.repartitionByRange(tasks, "n", "series_id").sortWithinPartitions("n")
    more = _once(spark, sf_dir, "compared-rest", lambda: labelled(compare_sizes(near(all_blocks(spark, sf_dir, rest)), COMPARED)))
    frames = compared(spark, sf_dir).select(*more.columns).unionByName(more)
    picked = _least_bits(_sampled(frames, 0.02))  # the sample's frames are among them: choose_codec would measure these blocks again
    every = frames.groupBy("workload", "series_id", "codec").agg(F.sum("bits_total").alias("bits"), F.sum("bits_raw").alias("raw"))
    best = every.groupBy("workload", "series_id").agg(F.min("bits").alias("best_bits"), F.max(F.when(F.col("codec") == "specres", F.col("bits"))).alias("own_bits"), F.max("raw").alias("raw"))
    chosen = every.join(picked, ["series_id", "codec"]).select("series_id", F.col("bits").alias("picked_bits"))
    g = best.join(chosen, "series_id").groupBy("workload").agg(*[F.sum(c).alias(c) for c in ("raw", "picked_bits", "best_bits", "own_bits")])
    return g.select("workload", *[(F.col("raw") / F.col(f"{c}_bits")).alias(f"{c}_ratio") for c in ("picked", "best", "own")])


#: Parquet's own codecs and encodings, as options of the writer: values as columns of rows.
PARQUET = {
    "parquet_zstd": {"compression": "zstd"}, "parquet_lz4_raw": {"compression": "lz4_raw"}, "parquet_snappy": {"compression": "snappy"}, "parquet_dictionary": {"compression": "uncompressed"},
    "parquet_plain": {"compression": "uncompressed", "parquet.enable.dictionary": "false"}, "parquet_delta": {"compression": "uncompressed", "parquet.enable.dictionary": "false", "parquet.writer.version": "PARQUET_2_0"},
}
FILE_FORMATS = (*COMPARED, *PARQUET)


def _file_bytes(spark: SparkSession, path: str) -> int:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(where).getLength()


def _file_trip(spark: SparkSession, blocks: DataFrame, name: str, mib: float) -> tuple:
    """One format's bytes, speeds of writing and reading with all cores, and what was read back."""
    from specres.plans.engine import decode_blocks
    from specres.sources.frames import read_frames, write_frames

    path = f"{scratch_root(spark)}/specres/files-{uuid.uuid4().hex}"
    began = time.perf_counter()
    if name in PARQUET:
        blocks.select("series_id", F.posexplode("v").alias("i", "v"), "pos0").select("series_id", (F.col("pos0") + F.col("i")).alias("pos"), "v").write.options(**PARQUET[name]).parquet(path)
    else:
        write_frames(encode_blocks(blocks, options_for(name, verify=False)), path)
    wrote = time.perf_counter() - began
    began = time.perf_counter()
    back = spark.read.parquet(path) if name in PARQUET else decode_blocks(read_frames(spark, path))
    got = back.agg(F.count("*"), F.sum("v"), F.sum(F.col("v") * (F.col("pos") % 1009))).first()
    read = time.perf_counter() - began
    size = _file_bytes(spark, path)
    return name, mib, size, mib * 2**20 / size, mib / wrote, mib / read, *got


def e13_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W1-W10 written to files and read back by every codec and by Parquet's own codecs and encodings."""
    key = (spark.sparkContext.applicationId, sf_dir, "files")
    if key not in _KEPT:
        blocks = _once(spark, sf_dir, "file-blocks", lambda: all_blocks(spark, sf_dir).repartition(spark.sparkContext.defaultParallelism))
        mib = 8 * blocks.agg(F.sum("n")).first()[0] / 2**20
        rows = [_file_trip(spark, blocks, name, mib) for name in FILE_FORMATS]
        _KEPT[key] = spark.createDataFrame(rows, "format string, mib double, file_bytes long, ratio double, write_mib_s double, read_mib_s double, cnt long, total long, placed long")
    return _KEPT[key]


def e16_block_length(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for n in (256, 512, 1024, 2048, 4096):
        one = ms.compression_ratio(labelled(compare(all_blocks(spark, sf_dir, TEN, n), ("specres", "sprintz"))), "workload", "codec").withColumn("block", F.lit(n))
        out = one if out is None else out.unionByName(one)
    return out


def b13_truncation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Largest error when only a share of the coefficients stays and no residual repairs it."""
    shares = (0.05, 0.1, 0.25, 0.5, 1.0)

    def kernel(x: np.ndarray) -> dict:
        m = sp.bins(x.shape[1])
        return {"row": np.repeat(np.arange(len(x)), len(shares)), "share": np.tile(np.array(shares), len(x)), "error": np.stack([baselines.truncation_error(x, int(np.ceil(s * m))) for s in shares], 1).ravel().astype(np.float64)}

    return labelled(ms.per_block(all_blocks(spark, sf_dir), kernel, "share double, error double")).groupBy("workload", "share").agg(F.max("error").alias("most"), F.avg("error").alias("mean"))


def k8_model_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ms.cost_model_error(compared(spark, sf_dir).where("codec = 'specres'"), "workload")


def k28_spike(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bits of flat blocks with one spike, the least and the largest value of the events' blocks: left in the residual by the
    search, or forced into the spectrum."""
    modes = {"search": EncodeOptions(verify=False), "spectrum": EncodeOptions(beta=0, verify=False)}

    def kernel(x: np.ndarray) -> dict:
        from specres.kernels.frame import spectral_sizes

        flat = np.repeat(x.min(axis=1)[:, None], x.shape[1], axis=1)
        flat[np.arange(len(x)), x.argmax(axis=1)] = x.max(axis=1)
        bits = np.stack([8 * spectral_sizes(flat, o) for o in modes.values()], 1)
        return {"row": np.repeat(np.arange(len(x)), len(modes)), "mode": np.tile(np.array(list(modes)), len(x)), "bits": bits.ravel()}

    return ms.per_block(blocks_of(spark, sf_dir, "W7", 1024), kernel, "mode string, bits long").groupBy("mode").agg(F.sum("bits").alias("bits"))


EXPERIMENTS = {
    f.__name__: f
    for f in (
        e1_ratio_matrix, e1_geo_means, e1_average_gains, e1_wins, e1_pivot, e1_rollup, e2_throughput, e3_split_presets, e4_cut_curve, e4_cut_presets, e5_level_curve, e5_level_presets, e5_search_variants, e6_ablation, e6_average_drop, preset_gap, e7_stress,
        e8_waste, e8_crossover, e9_assumptions, e10_kept_coefficients, e11_residual_histogram, e11_spectrum_profile, e12_break_even, e14_decomposition, e15_picker, e16_block_length, b13_truncation, k8_model_error, k28_spike,
    )
}


# --- paths that queries take through sources, streams and files


def buff_filter_rows(frames: DataFrame, literal: int) -> DataFrame:
    """``series_id, pos`` of values above ``literal``, from byte planes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            series, pos = [], []
            for s, p0, n, payload in zip(*(batch.column(c).to_pylist() for c in ("series_id", "pos0", "n", "payload")), strict=True):
                at = np.flatnonzero(baselines.buff_filter(payload, n, literal))
                series += [s] * len(at)
                pos += (p0 + at).tolist()
            yield pa.RecordBatch.from_arrays([pa.array(series, pa.string()), pa.array(pos, pa.int64())], names=["series_id", "pos"])

    return frames.where(F.col("v_max") > literal).select("series_id", "pos0", "n", "payload").mapInArrow(run, "series_id string, pos long")


def through_source(spark: SparkSession, rows: DataFrame, n: int) -> DataFrame:
    from specres.sources.datasource import register_source

    register_source(spark)
    path = f"{scratch_root(spark).removeprefix('file://')}/specres/source-{uuid.uuid4().hex}"
    ordered = rows.select("series_id", "pos", "v").repartitionByRange("series_id", "pos").sortWithinPartitions("series_id", "pos")
    ordered.write.format("specres").option("path", path).option("n", n).mode("append").save()
    return spark.read.format("specres").option("path", path).load()


def through_stream(spark: SparkSession, rows: DataFrame, n: int) -> DataFrame:
    """Rows replayed as a stream (the place is the time), encoded by the stateful builder, and decoded."""
    from specres.plans.engine import decode_blocks
    from specres.streaming.blocks import OUT, encode_stream

    base = f"{scratch_root(spark)}/specres/stream-{uuid.uuid4().hex}"
    timed = rows.select("series_id", F.timestamp_seconds(F.col("pos") + 86400).alias("ts"), F.col("pos").alias("t"), "v")
    ends = rows.groupBy("series_id").agg((F.max("pos") + 1).alias("t")).select("series_id", F.timestamp_seconds(F.col("t") + 86400).alias("ts"), "t", F.lit(None).cast("long").alias("v"), F.lit(True).alias("ends"))
    timed.withColumn("ends", F.lit(False)).unionByName(ends).write.parquet(f"{base}/in")
    source = spark.readStream.schema("series_id string, ts timestamp, t long, v long, ends boolean").parquet(f"{base}/in")
    run = encode_stream(source, n).writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    run.awaitTermination()
    return decode_blocks(spark.read.schema(OUT).parquet(f"{base}/out"))


def _replayed(spark: SparkSession, rows: DataFrame, make, mode: str) -> DataFrame:
    """A table replayed as a stream through ``make``; the result table of all triggers."""
    base = f"{scratch_root(spark)}/specres/stream-{uuid.uuid4().hex}"
    rows.write.parquet(f"{base}/in")
    name = f"w{uuid.uuid4().hex}"
    out = make(spark.readStream.schema(rows.schema).parquet(f"{base}/in"))
    run = out.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    run.awaitTermination()
    return spark.table(name)


def _timed(events: DataFrame) -> DataFrame:
    return events.select("event_type", "user_id", F.col("ts").cast("timestamp").alias("ts"), "v")


def streamed_windows(spark: SparkSession, events: DataFrame, kind: str) -> DataFrame:
    """Events replayed through tumbling, sliding or session windows."""
    from specres.streaming.blocks import stream_session, stream_sliding, stream_tumbling

    start, count = F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), F.count("*").alias("cnt")
    makes = {
        "tumbling": lambda s: stream_tumbling(s, "ts", "6 hours", "1 hour", count, F.sum("v").alias("total")).select(start, "cnt", "total"),
        "sliding": lambda s: stream_sliding(s, "ts", "6 hours", "3 hours", "1 hour", count, by=("event_type",)).select(start, "event_type", "cnt"),
        "session": lambda s: stream_session(s, "ts", "12 hours", "1 hour", F.min("ts").alias("first"), count, by=("user_id",)).select("user_id", F.unix_micros("first").alias("t0"), "cnt"),
    }
    return _replayed(spark, _timed(events), makes[kind], "complete")


def streamed_join(spark: SparkSession, events: DataFrame, customers: DataFrame) -> DataFrame:
    """A stream joined with a static table, then counted."""
    make = lambda s: s.join(customers, s["user_id"] == customers["c_custkey"]).groupBy(F.col("c_mktsegment").alias("segment")).agg(F.count("*").alias("cnt"))
    return _replayed(spark, _timed(events), make, "complete")


def streamed_pairs(spark: SparkSession, events: DataFrame) -> DataFrame:
    """Two streams joined: events of even and of odd number of one user within an hour of each other."""
    base = f"{scratch_root(spark)}/specres/stream-{uuid.uuid4().hex}"
    sides = []
    for side, odd in (("a", 0), ("b", 1)):
        own = events.where(F.col("event_id") % 2 == odd).select(F.col("event_id").alias(f"{side}_id"), F.col("user_id").alias(f"{side}_user"), F.col("ts").cast("timestamp").alias(f"{side}_ts"))
        own.write.parquet(f"{base}/{side}")
        sides.append(spark.readStream.schema(own.schema).parquet(f"{base}/{side}").withWatermark(f"{side}_ts", "2 hours"))
    hour = F.expr("INTERVAL 1 HOUR")
    met = sides[0].join(sides[1], (F.col("a_user") == F.col("b_user")) & (F.col("b_ts") >= F.col("a_ts") - hour) & (F.col("b_ts") <= F.col("a_ts") + hour))
    name = f"w{uuid.uuid4().hex}"
    run = met.select("a_id", "b_id").writeStream.format("memory").queryName(name).outputMode("append").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    run.awaitTermination()
    return spark.table(name)


def streamed_dedupe(spark: SparkSession, events: DataFrame) -> DataFrame:
    """The first event of each user and type, as a stream keeps it; state is kept for the period of the events."""
    make = lambda s: s.withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["user_id", "event_type"]).select("user_id", "event_type")
    return _replayed(spark, _timed(events), make, "append").groupBy("user_id", "event_type").agg(F.count("*").alias("cnt"))


def through_formats(df: DataFrame) -> DataFrame:
    from specres.sources.tables import load_file

    spark, schema = df.sparkSession, ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in df.schema)
    for kind in ("csv", "json", "orc"):
        path = f"{scratch_root(spark)}/specres/{kind}-{uuid.uuid4().hex}"
        df.write.format(kind).save(path)
        df = load_file(spark, path, kind, schema)
    return df


