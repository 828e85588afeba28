"""The parameter search as plain columns: spectrum, level grid, split costs, cut and level, all explainable.

Rows are exploded per bin, level and width, so this is for inspecting blocks and for oracles; bulk encoding does
the same arithmetic in the kernels. Coefficients are snapped to three decimals so that other engines agree.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from specres.functions.columns import bit_length, cut_from_sigma, dequantize, quantize

LEVELS = (4, 6, 8, 10, 12)
_PART = ["series_id", "block_no"]


def dft_df(blocks: DataFrame, snap: int = 3) -> DataFrame:
    """``series_id, block_no, n, j, re, im`` of the stored bins."""
    angle = lambda i: F.lit(2.0) * F.pi() * ((i * F.col("j")) % F.col("n")) / F.col("n")
    opened = blocks.select(*_PART, "n", "v", F.explode(F.sequence(F.lit(0), F.floor(F.col("n") / 2).cast("int"))).alias("j"))
    total = lambda f: F.aggregate(F.transform("v", lambda x, i: x * f(angle(i))), F.lit(0.0), lambda a, x: a + x)
    snapped = lambda x: F.rint(x * 10**snap) / 10**snap + F.lit(0.0)
    return opened.select(*_PART, "n", "j", snapped(total(F.cos)).alias("re"), snapped(-total(F.sin)).alias("im"))


def idft_df(spectrum: DataFrame) -> DataFrame:
    """``series_id, block_no, i, x``: values from stored bins, rounded; interior bins count twice."""
    twice = F.when((F.col("j") == 0) | (2 * F.col("j") == F.col("n")), 1.0).otherwise(2.0)
    packed = spectrum.groupBy(*_PART, "n").agg(F.sort_array(F.collect_list(F.struct("j", (F.col("re") * twice).alias("re"), (F.col("im") * twice).alias("im")))).alias("f"))
    opened = packed.select(*_PART, "n", "f", F.explode(F.sequence(F.lit(0), F.col("n") - 1)).alias("i"))
    angle = lambda b: F.lit(2.0) * F.pi() * ((b["j"] * F.col("i")) % F.col("n")) / F.col("n")
    x = F.aggregate("f", F.lit(0.0), lambda a, b: a + b["re"] * F.cos(angle(b)) - b["im"] * F.sin(angle(b))) / F.col("n")
    return opened.select(*_PART, "i", F.rint(x).cast("long").alias("x"))


def parseval_df(blocks: DataFrame) -> DataFrame:
    """Energy of the values and of the spectrum over n, rounded to whole numbers."""
    w = F.when((F.col("j") == 0) | (2 * F.col("j") == F.col("n")), 1.0).otherwise(2.0)
    freq = dft_df(blocks, 6).groupBy(*_PART).agg(F.rint(F.sum(w * (F.col("re") * F.col("re") + F.col("im") * F.col("im"))) / F.max("n")).cast("long").alias("spectrum_energy"))
    time = blocks.select(*_PART, F.aggregate(F.transform("v", lambda x: x * x), F.lit(0).cast("long"), lambda a, x: a + x).alias("value_energy"))
    return time.join(freq, _PART)


def quantise_grid(spectrum: DataFrame, levels: tuple[int, ...] = LEVELS) -> DataFrame:
    """``beta, q_re, q_im`` beside each coefficient."""
    grid = spectrum.withColumn("beta", F.explode(F.array(*[F.lit(b) for b in levels])))
    return grid.withColumn("q_re", quantize("re", F.col("beta"))).withColumn("q_im", quantize("im", F.col("beta")))


def components_df(grid: DataFrame) -> DataFrame:
    """One row for each component: ``part`` (re, im), ``q`` and its bit length ``b``."""
    parts = F.explode(F.array(F.struct(F.lit("re").alias("part"), F.col("q_re").alias("q")), F.struct(F.lit("im").alias("part"), F.col("q_im").alias("q"))))
    return grid.select(*_PART, "n", "beta", "j", parts.alias("c")).select(*_PART, "n", "beta", "j", "c.part", "c.q").withColumn("b", bit_length("q"))


_SEQ = [*_PART, "beta", "part"]


def widths_df(components: DataFrame) -> DataFrame:
    """Layered widths (suffix maxima) and the steps between them."""
    rest = Window.partitionBy(*_SEQ).orderBy("j").rowsBetween(0, Window.unboundedFollowing)
    along = Window.partitionBy(*_SEQ).orderBy("j")
    w = components.withColumn("w", F.max("b").over(rest))
    return w.withColumn("width_drop", F.lag("w").over(along) - F.col("w"))


def layered_cost_df(components: DataFrame) -> DataFrame:
    """Bits of the whole component as one layered sequence."""
    w = widths_df(components)
    return w.groupBy(*_SEQ).agg((F.lit(7) + F.max("w") - F.min("w") + F.count("*") - 1 + F.sum(F.col("w") + 1)).alias("bits"))


def _index_bits():
    m = F.floor(F.col("n") / 2) + 1
    return F.ceil(F.log2(m)).cast("int")


def sparse_cost_df(components: DataFrame) -> DataFrame:
    """Bits of the whole component as a sparse tail."""
    filled = components.where("q <> 0")
    w = widths_df(filled)
    return w.groupBy(*_SEQ).agg((F.lit(7) + F.max("w") - F.min("w") + F.count("*") - 1 + F.sum(F.col("w") + 1 + _index_bits())).alias("bits"))


def split_curve_df(components: DataFrame) -> DataFrame:
    """``p, prefix_bits, suffix_bits`` for every split of every component.

    The widths of a prefix sum up to the last places of each width, which are running maxima.
    """
    so_far = Window.partitionBy(*_SEQ, "w").orderBy("j").rowsBetween(Window.unboundedPreceding, 0)
    longest = components.agg(F.coalesce(F.max("b"), F.lit(0)).alias("top"))
    by_width = components.crossJoin(F.broadcast(longest)).withColumn("w", F.explode(F.expr("sequence(1, greatest(top, 1))"))).withColumn("last", F.max(F.when(F.col("b") >= F.col("w"), F.col("j") + 1).otherwise(0)).over(so_far))  # the one row of the largest width
    sums = by_width.groupBy(*_SEQ, "j").agg(F.sum("last").alias("width_sum"))
    before = Window.partitionBy(*_SEQ).orderBy("j").rowsBetween(Window.unboundedPreceding, 0)
    after = Window.partitionBy(*_SEQ).orderBy("j").rowsBetween(0, Window.unboundedFollowing)
    c = components.join(sums, [*_SEQ, "j"])
    c = c.withColumn("prefix_bits", 7 + F.max("b").over(before) - F.col("b") + F.col("j") + F.col("width_sum") + F.col("j") + 1)
    c = c.withColumn("rest", F.max("b").over(after)).withColumn("each", F.when(F.col("b") > 0, F.col("rest") + 1 + _index_bits()).otherwise(0))
    c = c.withColumn("filled", F.sum(F.when(F.col("b") > 0, 1).otherwise(0)).over(after)).withColumn("tail", F.sum("each").over(after))
    c = c.withColumn("low", F.last(F.when(F.col("b") > 0, F.col("b")), ignorenulls=True).over(after))
    c = c.withColumn("suffix_bits", F.when(F.col("filled") > 0, 7 + F.col("rest") - F.col("low") + F.col("filled") - 1 + F.col("tail")).otherwise(0))
    # split p lies before bin p: the prefix ends at bin p - 1, the suffix begins at bin p
    keep = [*_SEQ, "n"]
    prefix = c.select(*keep, (F.col("j") + 1).alias("p"), "prefix_bits", F.lead("suffix_bits", 1, 0).over(Window.partitionBy(*_SEQ).orderBy("j")).alias("suffix_bits"))
    none = c.where("j = 0").select(*keep, F.lit(0).alias("p"), F.lit(0).alias("prefix_bits"), "suffix_bits")
    return prefix.unionByName(none).select(*keep, "p", F.col("prefix_bits").cast("long").alias("prefix_bits"), F.col("suffix_bits").cast("long").alias("suffix_bits"))


def best_split_df(curve: DataFrame) -> DataFrame:
    """The cheapest split of each component, the smallest on ties."""
    best = F.min(F.struct((F.col("prefix_bits") + F.col("suffix_bits")).alias("bits"), F.col("p")))
    return curve.groupBy(*_SEQ, "n").agg(best.alias("x")).select(*_SEQ, "n", "x.p", "x.bits")


def error_energy_df(grid: DataFrame) -> DataFrame:
    """Energy of the quantisation error, the deviation it predicts, and the cut, for each block and level."""
    w = F.when((F.col("j") == 0) | (2 * F.col("j") == F.col("n")), 1.0).otherwise(2.0)
    re, im = dequantize("q_re", F.col("beta")) - F.col("re"), dequantize("q_im", F.col("beta")) - F.col("im")
    e = grid.groupBy(*_PART, "beta", "n").agg(F.sum(w * (re * re + im * im)).alias("energy"))
    e = e.withColumn("energy", F.rint(F.col("energy") * 1000) / 1000).withColumn("sigma", F.sqrt("energy") / F.col("n"))
    return e.withColumn("cut", cut_from_sigma("sigma"))


def spectra_df(blocks: DataFrame, snap: int = 3) -> DataFrame:
    """``series_id, block_no, n, re, im``: the coefficients of ``dft_df`` as arrays over the stored bins, in one narrow stage."""
    bins = F.sequence(F.lit(0), F.floor(F.col("n") / 2).cast("int"))
    angle = lambda i, j: F.lit(2.0) * F.pi() * ((i * j) % F.col("n")) / F.col("n")
    total = lambda f, j: F.aggregate(F.transform("v", lambda x, i: x * f(angle(i, j))), F.lit(0.0), lambda a, x: a + x)
    snapped = lambda x: F.rint(x * 10**snap) / 10**snap + F.lit(0.0)
    return blocks.select(*_PART, "n", F.transform(bins, lambda j: snapped(total(F.cos, j))).alias("re"), F.transform(bins, lambda j: snapped(-total(F.sin, j))).alias("im"))


def _named(value: Column, f) -> Column:
    """``f(value)`` with ``value`` evaluated once."""
    return F.transform(F.array(value), f)[0]


def suffix_costs(b: Column, index_bits: Column) -> Column:
    """Bits of the sparse tail from every place on, the end included, for an array of bit lengths."""

    def step(a: Column, x: Column) -> Column:
        filled, rest = a["filled"] + F.when(x > 0, 1).otherwise(0), F.greatest(a["rest"], x)
        low, tail = F.when((a["low"] == 0) & (x > 0), x).otherwise(a["low"]), a["tail"] + F.when(x > 0, rest + 1 + index_bits).otherwise(0)
        state = F.struct(filled.alias("filled"), rest.alias("rest"), low.alias("low"), tail.alias("tail"), a["costs"].alias("costs"))
        cost = lambda s: F.when(s["filled"] > 0, 7 + s["rest"] - s["low"] + s["filled"] - 1 + s["tail"]).otherwise(0)
        return _named(state, lambda s: F.struct(s["filled"].alias("filled"), s["rest"].alias("rest"), s["low"].alias("low"), s["tail"].alias("tail"), F.array_append(s["costs"], cost(s)).alias("costs")))

    zero = F.lit(0)
    start = F.struct(zero.alias("filled"), zero.alias("rest"), zero.alias("low"), zero.alias("tail"), F.array(zero).alias("costs"))
    return F.aggregate(F.reverse(b), start, step, lambda a: F.reverse(a["costs"]))


def least_split_bits(b: Column, suffix: Column) -> Column:
    """Bits of the cheapest split of an array of bit lengths, whose tails cost ``suffix``.

    The widths of a prefix sum up to the last places of each width, as in ``split_curve_df``; the places are kept as an array.
    """

    def step(a: Column, j: Column) -> Column:
        x = F.element_at(b, j)
        state = F.struct(F.greatest(a["top"], x).alias("top"), F.transform(a["last"], lambda at, w: F.when(w < x, j).otherwise(at)).alias("last"))

        def met(s: Column) -> Column:
            prefix = 7 + s["top"] - x + j - 1 + F.aggregate(s["last"], F.lit(0), lambda total, at: total + at) + j
            return F.struct(s["top"].alias("top"), s["last"].alias("last"), F.least(a["best"], prefix + F.element_at(suffix, j + 1)).alias("best"))

        return _named(state, met)

    start = F.struct(F.lit(0).alias("top"), F.array_repeat(F.lit(0), F.array_max(b)).alias("last"), F.element_at(suffix, 1).alias("best"))
    return F.aggregate(F.sequence(F.lit(1), F.size(b)), start, step, lambda a: a["best"])


def _level_bits(blocks: DataFrame, levels: tuple[int, ...]) -> DataFrame:
    """Of each block and level the bit lengths ``b_re, b_im``, the costs ``s_re, s_im`` of their tails, and the cut."""
    grid = spectra_df(blocks).withColumn("beta", F.explode(F.array(*[F.lit(b) for b in levels])))
    beta = F.col("beta")
    c = grid.select(*_PART, "n", "beta", "re", "im", *[F.transform(part, lambda x: quantize(x, beta)).alias(f"q_{part}") for part in ("re", "im")])
    c = c.select("*", *[F.transform(f"q_{part}", bit_length).alias(f"b_{part}") for part in ("re", "im")])
    lost = lambda part: F.zip_with(part, f"q_{part}", lambda x, q: (dequantize(q, beta) - x) * (dequantize(q, beta) - x))
    twice = lambda e, j: F.when((j == 0) | (2 * j == F.col("n")), 1.0).otherwise(2.0) * e
    energy = F.aggregate(F.transform(F.zip_with(lost("re"), lost("im"), lambda x, y: x + y), twice), F.lit(0.0), lambda a, e: a + e)
    c = c.select(*_PART, "n", "beta", "b_re", "b_im", (F.rint(energy * 1000) / 1000).alias("energy"))
    tails = [suffix_costs(F.col(f"b_{part}"), _index_bits()).alias(f"s_{part}") for part in ("re", "im")]
    return c.select(*_PART, "n", "beta", "b_re", "b_im", *tails, cut_from_sigma(F.sqrt("energy") / F.col("n")).alias("cut"))


def whole_layered_bits(b: Column) -> Column:
    """Bits of an array of bit lengths as one layered sequence, without a tail."""
    step = lambda a, x: F.struct(F.greatest(a["rest"], x).alias("rest"), (a["total"] + F.greatest(a["rest"], x) + 2).alias("total"))
    zero = F.struct(F.lit(0).alias("rest"), F.lit(0).alias("total"))
    return F.aggregate(F.reverse(b), zero, step, lambda a: 7 + a["rest"] - F.element_at(b, -1) - 1 + a["total"])


def ablation_df(blocks: DataFrame, levels: tuple[int, ...] = LEVELS) -> DataFrame:
    """``codec, n, bits`` of each block at its best level: with the best splits, and with all values before or behind the split."""
    c = _level_bits(blocks, levels)
    resid = F.col("n") * (F.col("cut") + 1)
    kinds = {
        "specres": lambda part: least_split_bits(F.col(f"b_{part}"), F.col(f"s_{part}")),
        "layered_only": lambda part: whole_layered_bits(F.col(f"b_{part}")),
        "sparse_only": lambda part: F.element_at(f"s_{part}", 1),
    }
    each = F.array(*[F.struct(F.lit(name).alias("codec"), (bits("re") + bits("im") + resid).cast("long").alias("bits")) for name, bits in kinds.items()])
    return c.select(*_PART, "n", F.explode(each).alias("x")).groupBy(*_PART, "n", "x.codec").agg(F.min("x.bits").alias("bits"))


def beta_curve_df(blocks: DataFrame, levels: tuple[int, ...] = LEVELS) -> DataFrame:
    """``beta, bits_freq, cut, bits_resid, bits_total`` for each block and level.

    The arithmetic of ``split_curve_df`` and ``error_energy_df`` on arrays: a block stays one row for each level, nothing is
    exploded per bin or width, and there is no shuffle and no join.
    """
    c = _level_bits(blocks, levels)
    freq = sum(least_split_bits(F.col(f"b_{part}"), F.col(f"s_{part}")).cast("long") for part in ("re", "im"))
    c = c.select(*_PART, "n", "beta", freq.alias("bits_freq"), "cut")
    c = c.withColumn("bits_resid", (F.col("n") * (F.col("cut") + 1)).cast("long"))
    return c.select(*_PART, "beta", "bits_freq", "cut", "bits_resid", (F.col("bits_freq") + F.col("bits_resid")).alias("bits_total"))


def plain_costs_df(blocks: DataFrame) -> DataFrame:
    """``codec, n, bits`` of each block by coders that columns can say: offsets over the least value, deltas over the least
    delta, and groups of eight zigzagged deltas."""
    v, n = F.col("v"), F.col("n")
    steps = F.zip_with(F.slice("v", F.lit(2), n - 1), F.slice("v", F.lit(1), n - 1), lambda x, y: x - y)
    b = blocks.select("series_id", "block_no", "n", "v", F.concat(F.array(v[0]), steps).alias("d"), steps.alias("s"))
    zigzagged = F.transform("d", lambda x: F.when(x < 0, -2 * x - 1).otherwise(2 * x))
    groups = F.sequence(F.lit(0), F.floor((n - 1) / 8).cast("int"))
    b = b.select("*", zigzagged.alias("z")).select("*", F.transform(groups, lambda g: bit_length(F.array_max(F.slice("z", 8 * g + 1, F.lit(8))))).alias("widths"))
    offset = 64 + 7 + n * bit_length(F.array_max("v") - F.array_min("v"))
    delta = 64 + 64 + 8 + (n - 1) * F.when(n > 1, bit_length(F.array_max("s") - F.array_min("s"))).otherwise(0)
    grouped = F.aggregate("widths", F.lit(0), lambda a, w: a + 7 + 8 * w)
    each = F.array(*[F.struct(F.lit(c).alias("codec"), bits.cast("long").alias("bits")) for c, bits in (("offset", offset), ("delta", delta), ("grouped", grouped))])
    return b.select("series_id", "block_no", "n", F.explode(each).alias("x")).select("series_id", "block_no", "n", "x.codec", "x.bits")


def best_beta_df(curve: DataFrame) -> DataFrame:
    best = F.min(F.struct("bits_total", "beta", "cut"))
    return curve.groupBy(*_PART).agg(best.alias("x")).select(*_PART, "x.beta", "x.cut", "x.bits_total")


def residuals_df(blocks: DataFrame, levels: tuple[int, ...] = LEVELS) -> DataFrame:
    """``beta, i, r``: values less what the quantised spectrum stands for."""
    grid = quantise_grid(dft_df(blocks), levels)
    twice = F.when((F.col("j") == 0) | (2 * F.col("j") == F.col("n")), 1.0).otherwise(2.0)
    packed = grid.groupBy(*_PART, "n", "beta").agg(F.sort_array(F.collect_list(F.struct("j", (dequantize("q_re", F.col("beta")) * twice).alias("re"), (dequantize("q_im", F.col("beta")) * twice).alias("im")))).alias("f"))
    opened = packed.select(*_PART, "n", "beta", "f", F.explode(F.sequence(F.lit(0), F.col("n") - 1)).alias("i"))
    angle = lambda b: F.lit(2.0) * F.pi() * ((b["j"] * F.col("i")) % F.col("n")) / F.col("n")
    x = F.aggregate("f", F.lit(0.0), lambda a, b: a + b["re"] * F.cos(angle(b)) - b["im"] * F.sin(angle(b))) / F.col("n")
    near = opened.select(*_PART, "beta", "i", F.rint(F.rint(x * 1e6) / 1e6).cast("long").alias("x"))
    values = blocks.select(*_PART, F.posexplode("v").alias("i", "v"))
    return near.join(values, [*_PART, "i"]).select(*_PART, "beta", "i", (F.col("v") - F.col("x")).alias("r"))
