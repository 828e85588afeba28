"""Measures over frames: ratios, throughputs, ranks, model accuracy, costs in money."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from specres.functions.columns import geo_mean
from specres.kernels import residual as rs
from specres.kernels import search as se
from specres.kernels import spectral as sp
from specres.kernels.bits import bit_length
from specres.kernels.frequency import layered_widths, prefix_costs, ranked_cost, split_costs
from specres.plans.engine import by_length

MIB = 8 * 1024 * 1024


def compression_ratio(frames: DataFrame, *by: str) -> DataFrame:
    """Original bits over compressed bits, of sums, and the mean of the blocks' own ratios."""
    return frames.groupBy(*by).agg(
        F.sum("bits_raw").alias("bits_raw"), F.sum("bits_total").alias("bits_out"),
        (F.sum("bits_raw") / F.sum("bits_total")).alias("ratio"), F.avg(F.col("bits_raw") / F.col("bits_total")).alias("mean_block_ratio"),
    )


def throughput(frames: DataFrame, *by: str, seconds: str = "kernel_s") -> DataFrame:
    """MiB of original values for each kernel second of one core."""
    return frames.groupBy(*by).agg((F.sum("bits_raw") / MIB / F.sum(seconds)).alias("mib_per_s"))


def ranked_ratios(ratios: DataFrame) -> DataFrame:
    """``rnk`` of each codec in its workload, and the gain over the next."""
    w = Window.partitionBy("workload").orderBy(F.desc("ratio"), "codec")
    return ratios.withColumn("rnk", F.rank().over(w)).withColumn("gain_over_next", F.col("ratio") / F.lead("ratio").over(w) - 1)


def win_count(ranked: DataFrame) -> DataFrame:
    return ranked.groupBy("codec").agg(F.sum(F.when(F.col("rnk") == 1, 1).otherwise(0)).alias("wins"))


def geo_means(ratios: DataFrame) -> DataFrame:
    """Geometric means of each codec by category and over all workloads."""
    return ratios.groupBy("codec").pivot("category", ["periodic", "aperiodic"]).agg(geo_mean("ratio")).join(ratios.groupBy("codec").agg(geo_mean("ratio").alias("overall")), "codec")


def average_gains(means: DataFrame, own: str = "specres") -> DataFrame:
    """Of each average of ``geo_means``: our codec's, the best other codec's, and the gain over it."""
    names = ("periodic", "aperiodic", "overall")
    long = means.select("codec", F.explode(F.array(*[F.struct(F.lit(c).alias("average"), F.col(c).alias("ratio")) for c in names])).alias("x")).select("codec", "x.*")
    best = F.max(F.when(F.col("codec") != own, F.struct("ratio", "codec")))
    got = long.groupBy("average").agg(F.max(F.when(F.col("codec") == own, F.col("ratio"))).alias("own"), best.alias("next"))
    return got.select("average", "own", F.col("next.codec").alias("runner_up"), F.col("next.ratio").alias("next"), (F.col("own") / F.col("next.ratio") - 1).alias("gain"))


def cost_model_error(frames: DataFrame, *by: str) -> DataFrame:
    """Actual over estimated bits, less 1: what the estimate's neglect of outliers costs."""
    return frames.groupBy(*by).agg((F.sum(F.col("bits_freq") + F.col("bits_resid")) / F.sum("bits_est") - 1).alias("estimate_error"))


def per_block(blocks: DataFrame, kernel, schema: str) -> DataFrame:
    """Rows that ``kernel(x)`` gives for blocks of one length: a dict of arrays, led by ``row``.

    Arrays become columns of the schema's types whatever NumPy made of them; a value that doesn't fit is an error.
    """
    arrow = {"long": pa.int64(), "double": pa.float64(), "string": pa.string()}
    kinds = {name: arrow[kind] for name, kind in (column.split() for column in schema.split(", "))}

    def run(batches):
        for batch in batches:
            for rows, x in by_length(batch.column("v")):
                for at in range(0, len(x), 128):
                    got = kernel(x[at : at + 128])
                    own = pa.array(rows[at : at + 128][got.pop("row")])
                    yield pa.RecordBatch.from_arrays([batch.column("series_id").take(own), batch.column("block_no").take(own), *[pa.array(got[c]).cast(k) for c, k in kinds.items()]], names=["series_id", "block_no", *kinds])

    return blocks.select("series_id", "block_no", "v").mapInArrow(run, "series_id string, block_no long, " + schema)


def _tiled(rows: int, each: int) -> np.ndarray:
    return np.repeat(np.arange(rows), each)


def diagnostics(blocks: DataFrame) -> DataFrame:
    """Of each block at its chosen level: the error's mean and lag-1 correlation, predicted and true deviation,
    share of residuals below the cut, waste of layered widths, and coefficients that stay."""

    def kernel(x):
        n = x.shape[1]
        f = sp.dft(x)
        c = se.search(f, n)
        q_re, q_im, r = sp.decompose(x, c.beta)
        e = sp.dequantize(q_re, c.beta[:, None]) - f.real
        centred = e - e.mean(axis=1, keepdims=True)
        var = (centred**2).mean(axis=1)
        acf = (centred[:, 1:] * centred[:, :-1]).sum(axis=1) / np.maximum((centred**2).sum(axis=1), 1e-12)
        sigma = sp.predicted_sigma(sp.error_energy(f, q_re, q_im, c.beta[:, None], n), n)
        both = np.concatenate((q_re, q_im), axis=1).astype(np.int64)
        low = np.stack([np.where(np.arange(q.shape[1]) < p[:, None], q, 0) for q, p in ((q_re, c.p_re), (q_im, c.p_im))])
        w = layered_widths(low).astype(np.int64)
        inside = np.stack([np.arange(q_re.shape[1]) < p[:, None] for p in (c.p_re, c.p_im)])
        waste = ((w - bit_length(low)) * inside).sum(axis=(0, 2)) / np.maximum(((w + 1) * inside).sum(axis=(0, 2)), 1)
        return {
            "row": np.arange(len(x)), "beta": c.beta, "cut": c.cut, "error_mean_norm": e.mean(axis=1) / np.sqrt(np.maximum(var, 1e-12)), "error_acf1": acf,
            "sigma_predicted": sigma, "sigma_true": np.sqrt((r.astype(np.float64) ** 2).mean(axis=1)), "coverage": (np.abs(r) < 2.0 ** np.maximum(c.cut, 0)[:, None]).mean(axis=1),
            "waste": waste, "kept": (both != 0).sum(axis=1), "n": np.full(len(x), n),
        }

    return per_block(blocks, kernel, "beta long, cut long, error_mean_norm double, error_acf1 double, sigma_predicted double, sigma_true double, coverage double, waste double, kept long, n long")


def level_tradeoff(blocks: DataFrame, levels=tuple(range(0, 32, 2))) -> DataFrame:
    """For each level: coefficients that stay, residual deviation, estimated bits of both parts."""

    def kernel(x):
        n, out = x.shape[1], []
        f = sp.dft(x)
        for b in levels:
            c = se.level_costs(f, n, b)
            q_re, q_im, r = sp.decompose(x, b)
            out.append((np.full(len(x), b), (q_re != 0).sum(axis=1) + (q_im != 0).sum(axis=1), np.sqrt((r.astype(np.float64) ** 2).mean(axis=1)), c.bits_freq, c.bits_resid))
        cols = [np.stack(k, 1).ravel() for k in zip(*out, strict=True)]
        return {"row": _tiled(len(x), len(levels)), "beta": cols[0], "kept": cols[1], "sigma": cols[2], "bits_freq": cols[3], "bits_resid": cols[4]}

    return per_block(blocks, kernel, "beta long, kept long, sigma double, bits_freq long, bits_resid long")


def cut_tradeoff(blocks: DataFrame) -> DataFrame:
    """Exact residual bits of every cut at the chosen level, and the cut that the model picks."""

    def kernel(x):
        n = x.shape[1]
        c = se.search(sp.dft(x), n)
        costs = rs.cut_costs(sp.decompose(x, c.beta)[2])
        k = costs.shape[1]
        return {"row": _tiled(len(x), k), "cut": np.tile(np.arange(k), len(x)), "bits": costs.ravel(), "model_cut": np.repeat(c.cut, k)}

    return per_block(blocks, kernel, "cut long, bits long, model_cut long")


def split_tradeoff(blocks: DataFrame, ratios=tuple(i / 10 for i in range(11))) -> DataFrame:
    """Frequency bits at preset splits and at the best split, at the chosen level."""

    def kernel(x):
        n = x.shape[1]
        c = se.search(sp.dft(x), n)
        q_re, q_im, _ = sp.decompose(x, c.beta)
        total = [split_costs(bit_length(q)) for q in (q_re, q_im)]
        m = q_re.shape[1]
        presets = np.stack([total[0][:, int(r * m)] + total[1][:, int(r * m)] for r in ratios], 1)
        return {"row": _tiled(len(x), len(ratios)), "split": np.tile(np.array(ratios), len(x)), "bits": presets.ravel().astype(np.int64), "best_bits": np.repeat(c.bits_freq, len(ratios))}

    return per_block(blocks, kernel, "split double, bits long, best_bits long")


def residual_histogram(blocks: DataFrame) -> DataFrame:
    """How many residuals have each bit length, at the chosen level."""

    def kernel(x):
        c = se.search(sp.dft(x), x.shape[1])
        b = bit_length(sp.decompose(x, c.beta)[2])
        top = int(b.max(initial=0)) + 1
        hist = np.stack([(b == k).sum(axis=1) for k in range(top)], 1)
        return {"row": _tiled(len(x), top), "bits": np.tile(np.arange(top), len(x)), "values": hist.ravel()}

    return per_block(blocks, kernel, "bits long, values long")


def spectrum_profile(blocks: DataFrame) -> DataFrame:
    """Left and right of the chosen split: bins, zeros and mean bit length of the real parts."""

    def kernel(x):
        c = se.search(sp.dft(x), x.shape[1])
        q = sp.decompose(x, c.beta)[0]
        left = np.arange(q.shape[1]) < c.p_re[:, None]
        b = bit_length(q)
        out = {"row": np.repeat(np.arange(len(x)), 2), "side": np.tile(np.array(["left", "right"]), len(x))}
        for name, what in (("bins", np.ones_like(q)), ("zeros", q == 0), ("bits", b)):
            out[name] = np.stack([(what * left).sum(axis=1), (what * ~left).sum(axis=1)], 1).ravel().astype(np.int64)
        return out

    return per_block(blocks, kernel, "side string, bins long, zeros long, bits long")


def waste_crossover(blocks: DataFrame, seed: int = 7) -> DataFrame:
    """Of each block, sorted to fall and then disordered step by step: swapped fraction, wasted and all bits of the layered
    payload, layered bits and ranked bits."""
    steps = range(0, 101, 5)

    def kernel(x):
        n, out = x.shape[1], []
        base = -np.sort(-np.abs(x), axis=1)
        rng = np.random.default_rng(seed)
        for percent in steps:
            a = base.copy()
            at = rng.permutation(n)[: n * percent // 100]
            a[:, at] = base[:, rng.permutation(at)]
            b, w = bit_length(a), layered_widths(a).astype(np.int64)
            out.append((np.full(len(x), percent / 100), (w - b).sum(axis=1), (w + 1).sum(axis=1), prefix_costs(b)[:, n], ranked_cost(b, n)))
        cols = [np.stack(k, 1).ravel() for k in zip(*out, strict=True)]
        return {"row": _tiled(len(x), len(steps)), "swapped": cols[0], "wasted": cols[1], "payload": cols[2], "layered_bits": cols[3], "ranked_bits": cols[4]}

    return per_block(blocks, kernel, "swapped double, wasted long, payload long, layered_bits long, ranked_bits long")


def break_even(ratio: Column, rival_ratio: Column, speed: Column, rival_speed: Column, cpu_hour: float = 0.0116, gb_month: float = 0.03, tb_gb: float = 1000.0) -> dict[str, Column]:
    """Of 1 TB: extra dollars to encode, GB saved, dollars saved a month, and days until they meet."""
    mib = tb_gb * 1e9 / 2**20 if tb_gb == 1000.0 else tb_gb * 1024.0
    extra = (F.lit(mib) / speed - F.lit(mib) / rival_speed) / 3600 * cpu_hour
    saved = F.lit(tb_gb) / rival_ratio - F.lit(tb_gb) / ratio
    month = saved * gb_month
    return {"extra_usd": extra, "saved_gb": saved, "saved_usd_month": month, "days": extra / month * 30}
