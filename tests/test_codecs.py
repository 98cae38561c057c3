import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from strandex.operators import codecs as c

WHOLE = st.lists(st.integers(1, 1 << 40), min_size=1, max_size=60)


def small(xs):
    return [1 + x % 5000 for x in xs]


@settings(max_examples=60, deadline=None)
@given(WHOLE, st.integers(1, 900))
def test_codes_read_back(xs, b):
    for name, (enc, dec) in c.CODES.items():
        if name in ("golomb", "rice"):
            ys = small(xs)
            b2 = 1 << (b.bit_length() - 1) if name == "rice" else b
            bits = enc(np.array(ys), b2)
            assert dec(bits.tobytes(), 0, len(ys), b2) == (ys, len(bits))
        else:
            bits = enc(np.array(xs))
            assert dec(bits.tobytes(), 0, len(xs)) == (xs, len(bits))


@settings(max_examples=40, deadline=None)
@given(st.lists(st.lists(st.integers(1, 4000), min_size=1, max_size=50), min_size=1, max_size=60), st.integers(1, 600), st.sampled_from(list(c.CODES)))
def test_lists_coded_together_equal_lists_coded_alone(lists, most, code):
    n = np.array([len(x) for x in lists])
    b = np.array([1 << i % 9 if code == "rice" else 1 + (i * 37) % most for i in range(len(lists))])
    gaps, tfs = np.concatenate(lists), np.concatenate([[1 + y % 13 for y in x] for x in lists])
    data, offsets, bits = c.pack_lists(gaps, tfs, b, np.r_[0, np.cumsum(n)], code)
    encode = c.CODES[code][0]
    for i, x in enumerate(lists):
        alone = np.concatenate([encode(x, int(b[i])), c.gamma_encode([1 + y % 13 for y in x])])
        assert bits[i] == len(alone) and data[offsets[i] : offsets[i + 1]].tobytes() == np.packbits(alone).tobytes()
    g, t = c.unpack_lists(data, offsets, n, b, code)
    assert (g == gaps).all() and (t == tfs).all()


def test_worked_costs(spark):
    assert c.parameter(10, 3) == 2
    assert len(c.golomb_encode(np.array([2, 3, 4]), 2)) == 8
    assert len(c.golomb_encode(np.array([2, 3, 4]), 3)) == 9
    assert len(c.golomb_encode(np.array([1, 1]), 1)) == 2
    df = spark.createDataFrame([(x,) for x in (1, 2, 3, 4, 9)], "x long")
    got = df.select(c.gamma_bits(F.col("x")).alias("g"), c.delta_bits(F.col("x")).alias("d")).collect()
    assert [r.g for r in got] == [1, 3, 3, 5, 7]
    assert [r.d for r in got] == [1, 4, 4, 5, 8]
    p = spark.range(1).select(c.golomb_parameter(F.lit(10), F.lit(3)).alias("a"), c.golomb_parameter(F.lit(10), F.lit(3), "approx").alias("b")).first()
    assert (p.a, p.b) == (2, 3)


@settings(max_examples=40, deadline=None)
@given(st.lists(st.integers(1, 3000), min_size=1, max_size=40), st.integers(1, 700))
def test_bits_are_the_closed_form(xs, b):
    w = (b - 1).bit_length()
    short = (1 << w) - b
    want = sum((x - 1) // b + 1 + (0 if b == 1 else w - 1 if (x - 1) % b < short else w) for x in xs)
    assert len(c.golomb_encode(np.array(xs), b)) == want


@settings(max_examples=40, deadline=None)
@given(st.sets(st.text(min_size=1, max_size=8), max_size=50))
def test_front_coding_reads_back(words):
    words = sorted(words, key=str.encode)
    words = [w for w in words if not any(0xD800 <= ord(ch) < 0xE000 for ch in w)]
    assert [w for head, body in c.front_code(words, 7) for w in c.front_decode(head, body)] == words
