import numpy as np
import pytest

from lanecodec.codec import Codec
from lanecodec.operators import cost
from lanecodec.queries import QUERIES
from lanecodec.sources.tables import SCHEMAS
from lanecodec.synth import exact_ranks, thresholds, zipf
from pyspark.sql import functions as F


def test_class_masses_equal_direct_sums_on_a_small_domain():
    for z in (0.0, 0.8, 1.0, 1.75):
        p = np.arange(1, 2**16, dtype=float) ** -z
        p /= p.sum()
        for base in (0, 1):
            value = np.arange(1, 2**16) - (1 - base)
            length = np.array([int(v).bit_length() for v in value])
            assert np.allclose(np.bincount(length, p, 17), cost.class_masses(z, base, 16), atol=1e-12)


def test_published_ratios_of_the_byte_code():
    ratio = lambda z: 100 * cost.expected_bits(Codec("byte_trim"), z) / 32
    assert abs(ratio(0.8) - 95) < 0.5 and abs(ratio(1.25) - 38) < 0.5
    assert cost.expected_bits(Codec("byte_trim"), 0.75) < 32 < cost.expected_bits(Codec("byte_trim"), 0.7)


def test_orderings_of_the_bit_codes():
    elias, four, zero = Codec("elias_gamma"), Codec("shared_gamma"), Codec("shared_gamma0")
    for z in (1.1, 1.75):
        assert cost.expected_bits(elias, z) < cost.expected_bits(four, z) < cost.expected_bits(zero, z)
    assert cost.expected_bits(four, 1.1, True) < cost.expected_bits(zero, 1.1, True) < cost.expected_bits(elias, 1.1)
    assert cost.expected_bits(zero, 1.75, True) < cost.expected_bits(four, 1.75, True) < cost.expected_bits(elias, 1.75)
    assert all(cost.expected_bits(c, 0.0) > 32 for c in (Codec("byte_trim"), elias, four, zero))


def test_break_even():
    assert abs(cost.break_even(Codec("byte_trim")) - 0.713) < 0.002 and abs(cost.break_even(Codec("shared_gamma")) - 1.006) < 0.002


def test_generated_values_follow_the_model(spark):
    assert thresholds(0.8)[0] == 10279837 and thresholds(1.75)[-2] == 4294967177
    for z in (0.8, 1.75):
        df = zipf(spark, 50_000, z).select(F.lit("z").alias("seq_id"), "pos", "value")
        for codec in (Codec("byte_trim"), Codec("elias_gamma")):
            got = cost.compression_ratio(df, codec).first().ratio
            assert got == pytest.approx(cost.expected_bits(codec, z) / 32, rel=0.02)
    ranks = exact_ranks(1.1, 200_000, np.random.default_rng(1))
    lengths = np.bincount([int(r).bit_length() for r in ranks], minlength=33) / len(ranks)
    assert np.abs(lengths - cost.class_masses(1.1)).max() < 0.005
    exact = zipf(spark, 5000, 1.1, method="exact").agg(F.min("value"), F.count("value")).first()
    assert tuple(exact) == (1, 5000)


def test_exact_samples_are_the_same_for_any_partitioning(spark):
    values = [sorted((r.pos, r.value) for r in zipf(spark, 10_000, 1.1, method="exact", partitions=n).collect()) for n in (1, 3, 8)]
    assert values[0] == values[1] == values[2] and len(values[0]) == 10_000


def test_curve_over_a_table_of_all_ranks_equals_the_model(spark):
    for z in (0.0, 0.8, 1.75):
        weights = cost.class_weights(spark.range(0, 2**12 - 1).select(F.col("id").alias("value")), [z]).collect()
        for base in (0, 1):
            w = np.zeros(13)
            for r in weights:
                if r.base == base:
                    w[r.b] = r.w
            assert np.allclose(w / w.sum(), cost.class_masses(z, base, 12), atol=1e-12)


def test_curve_follows_the_given_table(spark, tmp_path):
    """Totals of 0 and 4 cents: ranks 1 and 5, of 1 and 3 bits; values of 0 and 3 bits."""
    _orders(spark, tmp_path, [0.0, 0.04, None])
    rows = {(r.codec, r.k, r.z, r.in_order): r.bits for r in QUERIES["expected_bits_curve"](spark, str(tmp_path)).collect()}
    assert rows["elias_gamma", 4, 0.0, False] == 3.0 and rows["elias_gamma", 4, 1.0, True] == round((1 + 5 / 5) / 1.2, 6)
    assert rows["shared_gamma", 2, 0.0, False] == 0.75 * 4.5 + 0.25 * 1.5 and rows["shared_gamma", 2, 0.0, True] == 3.0
    assert rows["shared_gamma0", 4, 0.0, True] == (16 / 4 + 1 / 4) / 2


def _orders(spark, folder, totals):
    rows = [(i, i, "O", t, None, "1") for i, t in enumerate(totals)]
    spark.createDataFrame(rows, SCHEMAS["orders"]).write.parquet(f"{folder}/orders.parquet")


def test_break_even_of_a_table(spark, tmp_path):
    """Byte code, half the totals of 4 bytes and half of 1: pays where the mean of 34 and 10 bits falls below 32."""
    _orders(spark, tmp_path, [0.0, 2**31 / 100, 2**31 / 100 + 1])
    z = {(r.codec, r.k): r.z for r in QUERIES["break_even"](spark, str(tmp_path)).collect()}
    assert len(z) == 6 and z["byte_trim", 4] == next(i / 100 for i in range(-200, 301) if 10 + 34 * 2 * 2**(-31 * i / 100) < 32 * (1 + 2 * 2**(-31 * i / 100)))
    _orders(spark, tmp_path / "large", [2.0**31 / 100])
    none = {(r.codec, r.k): r.z for r in QUERIES["break_even"](spark, str(tmp_path / "large")).collect()}
    assert len(none) == 6 and set(none.values()) == {None}
