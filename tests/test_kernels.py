import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from specres.codecs import CODECS, decode_batch, encode_batch, options_for
from specres.codecs import baselines as bl
from specres.kernels import frequency as fq
from specres.kernels import residual as rs
from specres.kernels import search as se
from specres.kernels import spectral as sp
from specres.kernels.bits import Reader, bit_length, drop_bits, field_bits, fixed_bits
from specres.kernels.frame import EncodeOptions, decode_spectral, encode_spectral

EXAMPLE = np.array([[10, 13, 17, 12, 9, 14, 18, 11]])


def brute_widths(b):
    return [max(b[i:]) for i in range(len(b))]


def brute_layered(b):
    if not b:
        return 0
    w = brute_widths(b)
    return 7 + w[0] - w[-1] + len(w) - 1 + sum(w) + len(w)


def brute_split(b, index):
    out = []
    for p in range(len(b) + 1):
        tail = [x for x in b[p:] if x]
        out.append(brute_layered(b[:p]) + len(tail) * index + brute_layered(tail))
    return out


def test_bit_length_over_the_whole_range():
    v = np.array([0, 1, -1, 2, 3, 2**53 - 1, 2**53, 2**53 + 1, 2**62 - 1, 2**63 - 1, -(2**63), 5 - 2**62])
    assert bit_length(v).tolist() == [abs(int(x)).bit_length() for x in v]


@given(st.lists(st.integers(0, 64), min_size=1, max_size=60), st.integers(0, 2**32))
@settings(max_examples=60, deadline=None)
def test_fields_round_trip(widths, seed):
    rng = np.random.default_rng(seed)
    values = np.array([int(rng.integers(0, 2**63)) & ((1 << w) - 1) for w in widths], np.uint64)
    raw = np.packbits(field_bits(values, np.array(widths))).tobytes()
    assert Reader(raw).fields(np.array(widths)).tolist() == values.tolist()


@pytest.mark.parametrize("width", range(65))
def test_fixed_round_trip(width):
    values = np.array([0, 1, (1 << 64) - 1, 0x123456789ABCDEF], np.uint64) & np.uint64((1 << width) - 1)
    raw = np.packbits(fixed_bits(values, width)).tobytes()
    assert Reader(raw).fixed(4, width).tolist() == values.tolist()


def test_width_stream_round_trip_and_damage():
    w = np.array([9, 9, 7, 7, 7, 3, 0])
    raw = np.packbits(drop_bits(w)).tobytes()
    assert Reader(raw).drops(len(w), 9).tolist() == w.tolist()
    with pytest.raises(ValueError):
        Reader(b"").drops(5, 3)


def test_quantisation_example():
    q = sp.quantize(np.array([13.5]), 2)
    assert q[0] == 3 and sp.dequantize(q, 2)[0] == 12.0
    assert sp.quantize(np.array([2.5, 3.5, -0.5]), 0).tolist() == [2, 4, 0]


def test_layered_example():
    a = np.array([13, -6, 7, 2, -1, 0, 1])
    assert fq.layered_widths(a).tolist() == [4, 3, 3, 2, 1, 1, 1]
    assert fq.width_drops(fq.layered_widths(a)).tolist() == [1, 0, 1, 1, 0, 0]
    assert fq.layered_cost(a) == 38 == len(fq.layered_bits(a))


def test_rise_costs_one_bit_for_earlier_values():
    flat, rise = np.array([4, 4, 4, 4]), np.array([4, 4, 4, 8])
    assert fq.layered_cost(rise) - fq.layered_cost(flat) == 4


def test_residual_example_keeps_signs_of_multiples_of_the_cut():
    r = np.array([3, -8, 0, 21, -1, -16, 5])
    low, sign, high = rs.partition(r, 3)
    assert low.tolist() == [3, 0, 0, 5, 1, 0, 5] and sign.tolist() == [0, 1, 0, 0, 1, 1, 0] and high.tolist() == [0, 1, 0, 2, 0, 2, 0]
    raw = np.packbits(rs.splitbit_bits(r, 3)).tobytes()
    assert rs.read_splitbit(Reader(raw), 7, 3).tolist() == r.tolist()


def test_block_example():
    f = sp.dft(EXAMPLE)
    expected = {0: (77, 0), 1: (59, 0), 2: (53, 0), 3: (38, 1), 4: (43, 2), 5: (42, 3), 6: (50, 4), 7: (49, 4), 8: (48, 5)}
    for beta, (bits, cut) in expected.items():
        c = se.level_costs(f, 8, beta)
        assert (int(c.bits[0]), int(c.cut[0])) == (bits, cut)
    best = se.search(f, 8)
    assert (best.beta[0], best.p_re[0], best.p_im[0], best.cut[0], best.bits[0]) == (3, 3, 0, 1, 38)
    assert sp.decompose(EXAMPLE, 3)[2][0].tolist() == [1, 0, 0, -1, 0, 1, 1, -2]


def test_energy_identities():
    rng = np.random.default_rng(2)
    for n in (7, 64, 97):
        x = rng.integers(-1000, 1000, (5, n))
        f = sp.dft(x)
        w = sp.mirror_weights(n)
        assert np.allclose((x.astype(float) ** 2).sum(axis=1), (np.abs(f) ** 2 @ w) / n)
        q_re, q_im = sp.quantize(f.real, 4), sp.quantize(f.imag, 4)
        unrounded = x - sp.idft(sp.dequantize(q_re, 4) + 1j * sp.dequantize(q_im, 4), n)
        assert np.allclose((unrounded**2).mean(axis=1), sp.error_energy(f, q_re, q_im, 4, n) / n**2)


@given(st.lists(st.integers(-300, 300), min_size=1, max_size=40))
@settings(max_examples=80, deadline=None)
def test_split_tables_match_brute_force(values):
    a = np.array(values)
    b = bit_length(a)
    total = fq.split_costs(b[None, :])[0]
    assert total.tolist() == brute_split(b.tolist(), fq.width_for(len(a)))
    p, bits = fq.best_split(b[None, :])
    assert bits[0] == total.min() and p[0] == total.argmin()
    assert se.least_frequency_bits(b[None, :], "layered")[0] <= bits[0]
    assert fq.sparse_cost(a, 0, len(a)) == total[0] and fq.layered_cost(a) == total[-1]


@given(st.lists(st.integers(-5000, 5000), min_size=1, max_size=60))
@settings(max_examples=60, deadline=None)
def test_cut_costs_are_what_is_written(values):
    r = np.array(values)
    costs = rs.cut_costs(r[None, :])[0]
    for cut in range(len(costs)):
        assert len(rs.splitbit_bits(r, cut)) == costs[cut] + fq.width_for(len(r) + 1)


def test_search_matches_exhaustive_search():
    rng = np.random.default_rng(5)
    for n in (16, 63, 256):
        t = np.arange(n)
        x = np.stack([np.rint(900 * np.sin(t / 3) + rng.normal(0, 4, n)), np.cumsum(rng.integers(-9, 9, n)), rng.exponential(500, n) // 1, np.full(n, 7)]).astype(np.int64)
        f = sp.dft(x)
        betas = list(se.beta_range(f))
        totals = np.stack([se.level_costs(f, n, b).bits for b in betas], 1)
        got = se.search(f, n)
        assert (got.bits == totals.min(axis=1)).all() and (got.beta == np.array(betas)[totals.argmin(axis=1)]).all()
        local = se.search(f, n, mode="local")
        assert (local.bits >= got.bits).all()


def blocks():
    rng = np.random.default_rng(1)
    for n in (1, 2, 3, 7, 64, 97, 500):
        t = np.arange(n)
        tame = [np.zeros(n), np.full(n, -5), np.where(t == n // 2, 10**6, 0), 1000 * (-1) ** t, np.rint(5000 * np.sin(2 * np.pi * t / 32) + rng.normal(0, 5, n)), rng.integers(-(2**20), 2**20, n), np.cumsum(rng.integers(-50, 50, n))]
        yield np.stack(tame).astype(np.int64)
        yield np.stack([rng.integers(-(2**62), 2**62, n), np.full(n, 2**63 - 1), np.full(n, -(2**63)), np.where(t % 2, 2**53 + 1, -(2**53) - 1)])


@pytest.mark.parametrize("name", list(CODECS))
@pytest.mark.filterwarnings("ignore:invalid value")
def test_every_codec_is_lossless(name):
    for x in blocks():
        frames = encode_batch(x, options_for(name))
        assert (decode_batch([f.payload for f in frames], x.shape[1], name) == x).all()


@pytest.mark.parametrize("change", [{"cut": "exact"}, {"width_code": "rle"}, {"width_code": "min"}, {"freq_coder": "auto"}, {"beta": 8}, {"split": 0.3}, {"cut": 6}, {"search": "local"}, {"objective": "actual"}, {"betas": (3, 9)}, {"idft": "fixed"}])
@pytest.mark.filterwarnings("ignore:invalid value")
def test_every_option_is_lossless(change):
    for x in blocks():
        frames = encode_spectral(x, EncodeOptions(verify=False, **change))
        assert (decode_spectral([f.payload for f in frames], x.shape[1]) == x).all()


def test_bits_are_what_is_written():
    x = next(b for b in blocks() if b.shape[1] == 64)[3:]
    for f in encode_spectral(x, EncodeOptions()):
        assert (f.bits_freq + f.bits_resid + 7) // 8 + 17 == len(f.payload) or f.bits_resid == 64 * 64


def test_damage_raises():
    x = np.rint(5000 * np.sin(np.arange(256) / 5)).astype(np.int64)[None, :]
    payload = bytearray(encode_spectral(x, EncodeOptions())[0].payload)
    with pytest.raises(ValueError):
        decode_spectral([bytes(payload[:12])], 256)
    with pytest.raises(ValueError):
        decode_spectral([bytes(payload[:30])], 256)
    payload[-3] ^= 4
    with pytest.raises(ValueError):
        decode_spectral([bytes(payload)], 256)


def test_plane_filter():
    x = np.random.default_rng(4).integers(-3000, 90000, (3, 200))
    for row, payload in zip(x, bl.buff_encode(x), strict=True):
        for literal in (-5000, -3000, 0, 41234, 89999, 10**9):
            assert (bl.buff_filter(payload, 200, literal) == (row > literal)).all()


def test_sprintz_bits_without_runs():
    x = np.random.default_rng(4).integers(-300, 900, (3, 200))
    for bits, payload in zip(bl.sprintz_bits(x), bl.sprintz_encode(x, zero_runs=False), strict=True):
        assert len(payload) == (bits + 7) // 8


def test_truncation_loses_and_the_residual_repairs():
    x = np.random.default_rng(3).integers(0, 1000, (2, 128))
    assert (bl.truncation_error(x, 8) > 0).all() and (bl.truncation_error(x, 65) == 0).all()


def test_periodic_data_favours_the_spectral_codec():
    rng = np.random.default_rng(9)
    x = np.rint(1200 * np.sin(2 * np.pi * np.arange(2048) / 73) + 2000 + rng.exponential(100, (4, 2048))).astype(np.int64)
    size = {c: sum(len(f.payload) for f in encode_batch(x, options_for(c))) for c in ("specres", "sprintz", "incumbent_delta", "zstd", "lz4", "ranked", "bitpack")}
    assert size["specres"] < min(size["sprintz"], size["incumbent_delta"], size["zstd"], size["lz4"]) and size["specres"] <= min(size["ranked"], size["bitpack"])


def test_sizes_are_those_of_the_payloads():
    from specres.codecs import CODECS, encode_batch, options_for, size_batch

    rng = np.random.default_rng(5)
    tops = np.array([[np.iinfo(np.int64).max], [np.iinfo(np.int64).min], [1 << 62], [-1]])
    for n in (1, 2, 3, 9, 64, 1025, 2600):
        tone = np.rint(5000 * np.sin(np.arange(n) / 9)).astype(np.int64)
        x = np.stack([np.zeros(n, np.int64), np.full(n, 7), np.arange(n), tone, tone + rng.integers(-9, 9, n), rng.integers(0, 256, n), rng.integers(-(1 << 62), 1 << 62, n), np.where(rng.random(n) < 0.01, 99999, 0), rng.integers(-5, 70000, n)])
        for block in (x, x[5:6], x[1:3], x[[7, 0]], np.broadcast_to(tops, (4, n)).copy(), np.where(np.arange(n) % 2, tops, 0)):
            for name in CODECS:
                o = options_for(name, verify=False)
                assert size_batch(block, o).tolist() == [len(f.payload) for f in encode_batch(block, o)], (name, n)
