from lanecodec.llm import mixing

SCHEMA = "doc_id long, source string, text string, mix_size string"


def reshared(sizes: list[int], weights: list[float], budget: float = 1.5, cap: float = 2.0) -> list[float]:
    """Targets by resharing, round by round, what the capped sources leave."""
    capped: set[int] = set()
    while True:
        left = budget * sum(sizes) - sum(cap * sizes[i] for i in capped)
        total = sum(w for i, w in enumerate(weights) if i not in capped)
        target = [cap * s if i in capped else left * weights[i] / total for i, s in enumerate(sizes)]
        above = {i for i, s in enumerate(sizes) if i not in capped and target[i] > cap * s}
        if not above:
            return target
        capped |= above


def test_targets_equal_resharing(spark):
    for sizes in ([100, 10, 1000, 50, 700, 3], [5, 5, 5], [1], [0, 10], [1000, 1, 1, 1, 1, 1, 1], [7, 900, 900, 900]):
        rows = [(f"s{i:02d}", s) for i, s in enumerate(sizes)]
        found = {r.source: r.target for r in mixing.targets(spark.createDataFrame(rows, "source string, source_size long")).collect()}
        expected = reshared(sizes, [(5.0, 2.0, 1.0)[i % 3] for i in range(len(sizes))])
        assert all(abs(found[f"s{i:02d}"] - e) < 1e-6 for i, e in enumerate(expected)), (sizes, found, expected)


def test_source_order_is_by_code_point_with_null_last(spark):
    rows = [("b", 10_000), ("B", 10_000), (None, 10_000)]
    found = {r.source: r.target for r in mixing.targets(spark.createDataFrame(rows, "source string, source_size long"), budget=0.5).collect()}
    assert found["B"] > found["b"] > found[None]


def test_copies_follow_the_rate_and_reruns_agree(spark):
    docs = spark.createDataFrame([(i, f"s{i % 3}", "w " * (i % 17 + 1), "own") for i in range(3000)], SCHEMA)
    planned = mixing.plan(docs)
    rows = planned.collect()
    assert sorted(map(str, rows)) == sorted(map(str, mixing.plan(docs.repartition(7)).collect()))
    by = {}
    for r in rows:
        assert r.mix_copies <= 2
        by.setdefault(r.row.source, [0, r.mix_target])[0] += r.mix_size * r.mix_copies
    assert all(abs(taken - target) <= 0.08 * target for taken, target in by.values())
    mixed = mixing.mix(docs)
    assert mixed.columns == [*docs.columns, "mix_copy"]
    assert mixed.count() == sum(r.mix_copies for r in rows)
    assert mixed.select("mix_size").distinct().collect()[0][0] == "own"


def test_nulls_empty_texts_and_empty_tables(spark):
    docs = spark.createDataFrame([(1, None, None, None), (None, "a", "", None), (3, "a", "x \t\n y", None), (3, "a", "x \t\n y", None)], SCHEMA)
    rows = mixing.plan(docs).collect()
    assert sorted(r.mix_size for r in rows) == [0, 0, 2, 2]
    assert len({r.mix_copies for r in rows if r.row.doc_id == 3}) == 1
    assert mixing.mix(docs.where("false")).count() == 0
