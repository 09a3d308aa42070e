import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).parent))
from compare import assert_same  # noqa: E402

from lanecodec.codec import NAMES  # noqa: E402
from lanecodec.queries import ORACLE_SQL, QUERIES  # noqa: E402
from lanecodec.sources.tables import SCHEMAS  # noqa: E402


@pytest.mark.parametrize("name", sorted(ORACLE_SQL))
def test_query_equals_sql(spark, sf_dir, name):
    assert_same(QUERIES[name](spark, sf_dir), ORACLE_SQL[name], sf_dir)


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(ORACLE_SQL)))
def test_query_without_sql_has_rows(spark, sf_dir, name):
    assert QUERIES[name](spark, sf_dir).count() > 0


def test_orderings_on_generated_data(spark, sf_dir):
    rows = {(r.codec, r.seq_id): r.ratio for r in QUERIES["zipf_ratio_table"](spark, "/root/testdata/sf0.01").collect()}
    for z in (1.1, 1.75):
        e, s, s0 = (rows[c, f"z{z}_base0_natural"] for c in ("elias_gamma", "shared_gamma", "shared_gamma0"))
        assert e < s < s0
    assert rows["shared_gamma", "z1.1_base0_sorted"] < rows["shared_gamma0", "z1.1_base0_sorted"] < rows["elias_gamma", "z1.1_base0_sorted"]
    assert rows["shared_gamma0", "z1.75_base0_sorted"] < rows["shared_gamma", "z1.75_base0_sorted"] < rows["elias_gamma", "z1.75_base0_sorted"]
    assert abs(rows["byte_trim", "z0.8_base1_natural"] - 0.95) < 0.01 and abs(rows["byte_trim", "z1.25_base1_natural"] - 0.38) < 0.01


def test_entry_points():
    sys.path.insert(0, str(Path(__file__).parents[1]))
    import __spark_entry__

    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())
    assert set(QUERIES) <= set(__spark_entry__.queries())


@pytest.mark.parametrize("name", NAMES)
def test_domain_trips_carry_the_rows_of_the_given_table(spark, sf_dir, tmp_path, name):
    spark.read.parquet(f"{sf_dir}/customer.parquet").where("c_custkey < 12").write.parquet(f"{tmp_path}/customer.parquet")
    rows = QUERIES[f"roundtrip_domain_{name}"](spark, str(tmp_path)).collect()
    assert len(rows) == 12 * (8 if name == "elias_gamma" else 28)
    assert {r.value for r in rows if r.seq_id == "64 mixed"} == {r.value for r in rows if r.seq_id == "64 ascending"}
    assert max(r.value for r in rows) > 2**63 - 26 and min(r.value for r in rows) < 25


def test_permutation_table_packs_the_rows_of_the_given_table(spark, tmp_path):
    rows = [(i, key, "O", 0.0, None, "1") for i, key in enumerate((1, 2**8, 2**16 + 2, 2**24 + 3, 7))]
    spark.createDataFrame(rows, SCHEMAS["orders"]).write.parquet(f"{tmp_path}/orders.parquet")
    used = {r.trim_mask: (r.n_blocks, r.first_payload, r.last_payload, r.total) for r in QUERIES["perm_lut_k4"](spark, str(tmp_path)).collect()}
    assert len(used) == 256 and sum(u[0] for u in used.values()) == 4
    assert used[0b11100100] == (1, "01010001000201000003", "01010001000201000003", 1 + 2**8 + 2**16 + 2 + 2**24 + 3)
    assert used[0b11111111] == (3, "00000000", "07000000", 7) and used[0] == (0, None, None, None)
