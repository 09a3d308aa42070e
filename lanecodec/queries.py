"""One query per method, variant, baseline, measure and operator, over the given tables, with DuckDB SQL where it has the same meaning."""

from __future__ import annotations

import re
import uuid
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from .codec import NAMES, TRANSFORMS, Codec
from .functions import bits as B
from .functions.codewords import block_codewords, codeword
from .functions.sql import register_sql
from .luts import lut_table
from .operators import bitmaps, chunkstore, cost, postings
from .operators.joins import asof_chunk, range_join
from .operators.order import block_arrays, with_chunks, with_position, with_position_in_parts, with_ranks
from .plans.planner import CompressedTable, chunk_filter, choose_codec, costs, metadata_only, report as one_pass_report, sampled_blocks
from .sources import chunks as chunk_source, formats
from .sources.tables import SCHEMAS, load
from .storage import ensure_checkpoint_dir, materialize
from .streaming import windows
from .synth import dyadic_rank, thresholds
from .tasks import copy_plain, sum_plain

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}

_LINE = ("l_orderkey", "l_linenumber", "value")
#: name -> table, value, order. Values are written in the SQL that both engines share.
SEQUENCES = {
    "linenumber": ("lineitem", "CAST(l_linenumber AS BIGINT)", _LINE),
    "quantity": ("lineitem", "CAST(round(l_quantity) AS BIGINT)", _LINE),
    "discount": ("lineitem", "CAST(round(l_discount * 100) AS BIGINT)", _LINE),
    "partkey": ("lineitem", "l_partkey", _LINE),
    "orderkey": ("lineitem", "l_orderkey", ("value",)),
    "price": ("lineitem", "CAST(round(l_extendedprice * 100) AS BIGINT)", _LINE),
    "custkey": ("orders", "o_custkey", ("o_orderkey",)),
    "total": ("orders", "CAST(round(o_totalprice * 100) AS BIGINT)", ("o_orderkey",)),
    "user": ("events", "user_id", ("event_id",)),
    "cents": ("events", "CAST(round(value * 100) AS BIGINT)", ("event_id",)),
    "nchars": ("documents", "n_chars", ("doc_id",)),
    "toxic": ("labels", "CAST(toxic AS BIGINT)", ("doc_id",)),
    "turn": ("conversations", "turn", ("conv_id", "turn")),
}


_ORDER = {
    "region": ("r_regionkey",), "nation": ("n_nationkey",), "customer": ("c_custkey",), "supplier": ("s_suppkey",), "part": ("p_partkey",), "orders": ("o_orderkey",),
    "lineitem": _LINE, "events": ("event_id", "value"), "documents": ("doc_id", "value"), "labels": ("doc_id", "value"), "benchmark": ("item_id", "value"), "pages": ("page_id", "value"),
    "conversations": ("conv_id", "turn", "value"), "embeddings": ("vec_id", "value"),
}


def _integer_columns() -> dict[str, tuple[str, str, tuple[str, ...]]]:
    """Every int and long column of every table, in the order of its table's key."""
    out = {}
    for table, schema in SCHEMAS.items():
        for column, kind in re.findall(r"(\w+) (int|long)\b", schema):
            order = tuple(dict.fromkeys("value" if k == column else k for k in _ORDER[table]))  # a key column is the value itself
            out[f"{table}.{column}"] = (table, f"CAST({column} AS BIGINT)", order)
    return out


INTEGER_COLUMNS = tuple(_integer_columns())
SEQUENCES |= _integer_columns()


def _values(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    table, expression, order = SEQUENCES[name]
    keys = [k for k in order if k != "value"]
    return load(spark, sf_dir, table).select(*keys, F.expr(expression).alias("coded")).withColumnRenamed("coded", "value")


def sequence(spark: SparkSession, sf_dir: str, name: str, in_order: bool = False) -> DataFrame:
    """(seq_id, pos, value) of a registered sequence, in its own order or sorted by value."""
    order = ("value",) if in_order else SEQUENCES[name][2]
    placed = with_position(_values(spark, sf_dir, name), list(order))
    return placed.select(F.lit(name).alias("seq_id"), "pos", "value")


def _sequence_rows(spark: SparkSession, sf_dir: str, names) -> tuple[DataFrame, list[str]]:
    """(number, keys, value) of several sequences, and the keys' names."""
    parts = []
    most = max(len(SEQUENCES[name][2]) for name in names)
    for number, name in enumerate(names):
        keys = [F.col(k).cast("long") for k in SEQUENCES[name][2]]
        keys += [F.lit(0).cast("long")] * (most - len(keys))
        parts.append(_values(spark, sf_dir, name).select(F.lit(number).alias("number"), *[k.alias(f"key{i}") for i, k in enumerate(keys)], "value"))
    return reduce(DataFrame.unionByName, parts), [f"key{i}" for i in range(most)]


def _named(placed: DataFrame, names, *more: str) -> DataFrame:
    return placed.select(F.element_at(F.array(*[F.lit(n) for n in names]), F.col("number") + 1).alias("seq_id"), "pos", "value", *more)


def sequences(spark: SparkSession, sf_dir: str, names) -> DataFrame:
    """(seq_id, pos, value) of several sequences, placed together by one sort; each partition holds its rows by sequence and position."""
    # Sorted and written by number, as a name is longer than a value.
    rows, keys = _sequence_rows(spark, sf_dir, names)
    return _named(with_position(rows, keys, ["number"], keep=["number", "value"], few_sequences=True), names)


def sequences_in_parts(spark: SparkSession, sf_dir: str, names) -> DataFrame:
    """(seq_id, pos, value, part) of several sequences; the rows of a part lie in one partition, in order, and nothing is written."""
    rows, keys = _sequence_rows(spark, sf_dir, names)
    return _named(with_position_in_parts(rows, keys, "number", ["number", "value"]), names, "part")


def unplaced(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """(seq_id, value), for codes that need no positions: no sort."""
    return _values(spark, sf_dir, name).select(F.lit(name).alias("seq_id"), "value")


def seq_sql(name: str, in_order: bool = False) -> str:
    table, expression, order = SEQUENCES[name]
    keys = [k for k in order if k != "value"]
    rename = ", ".join([*keys, f"{expression} AS coded"])
    by = "coded" if in_order else ", ".join("coded" if k == "value" else k for k in order)
    return f"SELECT '{name}' AS seq_id, row_number() OVER (ORDER BY {by}) - 1 AS pos, coded AS value FROM (SELECT {rename} FROM {table})"


def all_sql(names) -> str:
    return " UNION ALL ".join(f"({seq_sql(n)})" for n in names)


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLE_SQL[name] = sql
        return f

    return add


def _folder(spark: SparkSession, name: str) -> str:
    """A new folder beside the checkpoints, which all executors share."""
    ensure_checkpoint_dir(spark)
    return f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/{name}-{uuid.uuid4().hex}"


EFF = "length(bin(value))"
EFF_BYTES = "(length(bin(value)) + 7) // 8"

# ---------------------------------------------------------------- lengths and codewords


@query(
    "eff_lengths_partkey",
    f"SELECT DISTINCT l_partkey AS value, CAST({EFF_BYTES} AS INT) AS eff_bytes, CAST(4 - {EFF_BYTES} AS INT) AS lead_zero_bytes, CAST({EFF} AS INT) AS eff_bits, "
    f"CAST(CASE WHEN value = 0 THEN 32 ELSE 32 - {EFF} END AS INT) AS clz FROM (SELECT l_partkey, l_partkey AS value FROM lineitem)",
)
def eff_lengths(spark, sf_dir):
    v = F.col("value")
    rows = load(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("value")).distinct()
    return rows.select(v, B.eff_bytes(v).alias("eff_bytes"), B.lead_zero_bytes(v).alias("lead_zero_bytes"), B.eff_bits(v).alias("eff_bits"), B.clz(v).alias("clz"))


@query(
    "zero_conventions_discount",
    f"SELECT DISTINCT value, CAST({EFF} AS INT) AS bits_one, CAST(CASE WHEN value = 0 THEN 0 ELSE {EFF} END AS INT) AS bits_zero, CAST({EFF_BYTES} AS INT) AS bytes, value + 1 AS shifted "
    f"FROM ({seq_sql('discount')})",
)
def zero_conventions(spark, sf_dir):
    v = F.col("value")
    rows = unplaced(spark, sf_dir, "discount").select("value").distinct()
    return rows.select(v, B.eff_bits(v).alias("bits_one"), B.eff_bits(v, 0).alias("bits_zero"), B.eff_bytes(v).alias("bytes"), B.plus_one(v).alias("shifted"))


def _codeword_query(codec: Codec, column: str, table: str):
    def run(spark, sf_dir):
        v = F.col("value")
        rows = load(spark, sf_dir, table).select(F.col(column).cast("long").alias("value")).distinct()
        return rows.select(v, codeword(v, codec).alias("codeword"), B.value_bits(v, codec).alias("bits"))

    return run


QUERIES["codeword_byte_trim"] = _codeword_query(Codec("byte_trim"), "o_custkey", "orders")
ORACLE_SQL["codeword_byte_trim"] = f"""
SELECT value, lpad(bin(4 - {EFF_BYTES}), 2, '0') || lpad(bin(value), CAST(8 * ({EFF_BYTES}) AS INT), '0') AS codeword, CAST(2 + 8 * ({EFF_BYTES}) AS BIGINT) AS bits
FROM (SELECT DISTINCT o_custkey AS value FROM orders)"""
QUERIES["codeword_elias_gamma"] = _codeword_query(Codec("elias_gamma"), "p_size", "part")
ORACLE_SQL["codeword_elias_gamma"] = f"""
SELECT value, repeat('0', {EFF} - 1) || bin(value) AS codeword, CAST(2 * {EFF} - 1 AS BIGINT) AS bits FROM (SELECT DISTINCT CAST(p_size AS BIGINT) AS value FROM part)"""
QUERIES["codeword_elias_plus_one"] = _codeword_query(Codec("elias_gamma", transform="plus_one"), "toxic", "labels")
ORACLE_SQL["codeword_elias_plus_one"] = """
SELECT value, repeat('0', length(bin(value + 1)) - 1) || bin(value + 1) AS codeword, CAST(2 * length(bin(value + 1)) - 1 AS BIGINT) AS bits
FROM (SELECT DISTINCT CAST(toxic AS BIGINT) AS value FROM labels)"""


def _lanes_sql(name: str, k: int) -> str:
    """Every lane of every block, tail lanes as zeros."""
    return f"""seq AS ({seq_sql(name)}),
lanes AS (SELECT b.block_id, l.lane, coalesce(s.value, 0) AS value FROM (SELECT DISTINCT pos // {k} AS block_id FROM seq) b
  CROSS JOIN (SELECT range AS lane FROM range({k})) l LEFT JOIN seq s ON s.pos = b.block_id * {k} + l.lane)"""


def trimmed_blocks(df: DataFrame, k: int = 4) -> DataFrame:
    """(seq_id, block_id, n, trim_mask, payload): the horizontal layout of each block, in hex, by built-in functions."""
    kept = F.transform("values", lambda v: F.lpad(F.hex(v), B.eff_bytes(v) * 2, F.lit("0")))
    rows = block_arrays(df, k)
    return rows.select("seq_id", "block_id", "n", B.trim_mask(F.col("values")).alias("trim_mask"), F.array_join(kept, "").alias("payload"))


@query(
    "trim_mask_blocks",
    f"WITH {_lanes_sql('custkey', 4)} SELECT block_id, CAST(sum((4 - {EFF_BYTES}) << CAST(2 * (3 - lane) AS BIGINT)) AS BIGINT) AS trim_mask, "
    f"string_agg(lpad(hex(value), CAST(2 * ({EFF_BYTES}) AS INT), '0'), '' ORDER BY lane) AS payload FROM lanes GROUP BY block_id",
)
def trim_mask_blocks(spark, sf_dir):
    return trimmed_blocks(sequence(spark, sf_dir, "custkey")).select("block_id", "trim_mask", "payload")


@query(
    "lut_broadcast_decode",
    f"SELECT pos, value FROM ({seq_sql('custkey')})",
)
def lut_broadcast_decode(spark, sf_dir):
    """Decoding by a join with the permutation table; the table has 256 rows."""
    blocks = trimmed_blocks(sequence(spark, sf_dir, "custkey"))
    joined = blocks.join(F.broadcast(lut_table(spark, 4)), "trim_mask")

    def lane(i):
        def byte(j):
            source = F.get(F.col("unpack"), i * 4 + j)
            return F.when(source == 128, F.lit("00")).otherwise(F.substring("payload", source * 2 + 1, F.lit(2)))

        return F.conv(F.concat(*[byte(j) for j in range(4)]), 16, 10).cast("long")

    values = F.slice(F.transform(F.sequence(F.lit(0), F.lit(3)), lane), 1, F.col("n"))
    rows = joined.select("block_id", F.posexplode(values).alias("lane", "value"))
    return rows.select((F.col("block_id") * 4 + F.col("lane")).alias("pos"), "value")


_DROPPED = "[(m >> 6) & 3, (m >> 4) & 3, (m >> 2) & 3, m & 3]"


_PERMUTED = ("custkey", "total")


@query(
    "perm_lut_k4",
    f"""WITH masks AS (SELECT CAST(range AS INT) AS m, {_DROPPED} AS z FROM range(256)),
kept AS (SELECT m, list_filter(range(16), lambda b: b % 4 >= z[b // 4 + 1]) AS bytes FROM masks),
seqs AS MATERIALIZED ({all_sql(_PERMUTED)}),
lanes AS (SELECT b.seq_id, b.block_id, l.lane, coalesce(s.value, 0) AS value FROM (SELECT DISTINCT seq_id, pos // 4 AS block_id FROM seqs) b
  CROSS JOIN (SELECT range AS lane FROM range(4)) l LEFT JOIN seqs s ON s.seq_id = b.seq_id AND s.pos = b.block_id * 4 + l.lane),
blocks AS (SELECT CAST(sum((4 - {EFF_BYTES}) << CAST(2 * (3 - lane) AS BIGINT)) AS INT) AS m, string_agg(lpad(hex(value), CAST(2 * ({EFF_BYTES}) AS INT), '0'), '' ORDER BY lane) AS payload,
  sum(value) AS total FROM lanes GROUP BY seq_id, block_id),
used AS (SELECT m, count(*) AS n_blocks, min(payload) AS first_payload, max(payload) AS last_payload, CAST(sum(total) AS BIGINT) AS total FROM blocks GROUP BY m)
SELECT m AS trim_mask, CAST(len(bytes) AS INT) AS n_bytes,
  array_to_string(list_concat(bytes, list_transform(range(16 - len(bytes)), lambda i: 128)), ',') AS pack,
  array_to_string(list_transform(range(16), lambda b: coalesce(list_position(bytes, b) - 1, 128)), ',') AS unpack,
  coalesce(n_blocks, 0) AS n_blocks, first_payload, last_payload, total FROM kept LEFT JOIN used USING (m)""",
)
def perm_lut_k4(spark, sf_dir):
    """The permutation table at work: the blocks of each mask, packed by it (first and last payload) and unpacked again (their sum)."""
    lut = lut_table(spark, 4)
    blocks = block_arrays(sequences(spark, sf_dir, _PERMUTED), 4)
    raw = F.array_join(F.transform("values", lambda v: F.lpad(F.hex(v), 8, "0")), "")
    rows = blocks.select(B.trim_mask(F.col("values")).cast("int").alias("trim_mask"), raw.alias("raw")).join(F.broadcast(lut), "trim_mask")
    permuted = lambda text, order: F.array_join(F.transform(order, lambda p: F.when(p == 128, F.lit("00")).otherwise(F.substring(text, p * 2 + 1, F.lit(2)))), "")
    rows = rows.select("trim_mask", "unpack", permuted("raw", F.slice("pack", 1, F.col("n_bytes"))).alias("payload"))
    rows = rows.select("trim_mask", "payload", permuted("payload", F.col("unpack")).alias("back"))
    lanes = [F.conv(F.substring("back", i * 8 + 1, 8), 16, 10).cast("long") for i in range(4)]
    used = rows.groupBy("trim_mask").agg(
        F.count(F.lit(1)).alias("n_blocks"), F.min("payload").alias("first_payload"), F.max("payload").alias("last_payload"), F.sum(reduce(lambda a, b: a + b, lanes)).alias("total")
    )
    orders = [F.array_join(F.col(c).cast("array<string>"), ",").alias(c) for c in ("pack", "unpack")]
    return lut.join(used, "trim_mask", "left").select("trim_mask", "n_bytes", *orders, F.coalesce("n_blocks", F.lit(0).cast("long")).alias("n_blocks"), "first_payload", "last_payload", "total")


def _shared_query(codec: Codec, name: str):
    def run(spark, sf_dir):
        return block_codewords(block_arrays(sequence(spark, sf_dir, name), codec.k), codec).drop("seq_id")

    zeros = codec.name == "shared_gamma0"
    b = "CASE WHEN bit_or(value) = 0 THEN 0 ELSE length(bin(bit_or(value))) END" if zeros else "length(bin(bit_or(value)))"
    sql = f"""WITH {_lanes_sql(name, codec.k)},
blocks AS (SELECT block_id, CAST({b} AS INT) AS bits FROM lanes GROUP BY block_id)
SELECT block_id, bits, repeat('0', bits{'' if zeros else ' - 1'}) || '1' AS prefix,
  string_agg(CASE WHEN bits = 0 THEN '' ELSE lpad(bin(value), bits, '0') END, ' ' ORDER BY lane) AS words FROM lanes JOIN blocks USING (block_id) GROUP BY block_id, bits"""
    return run, sql


for _k in (1, 2, 4, 8):
    QUERIES[f"shared_gamma_blocks_k{_k}"], ORACLE_SQL[f"shared_gamma_blocks_k{_k}"] = _shared_query(Codec("shared_gamma", k=_k), "custkey")
QUERIES["shared_gamma0_blocks_k4"], ORACLE_SQL["shared_gamma0_blocks_k4"] = _shared_query(Codec("shared_gamma0"), "toxic")

# ---------------------------------------------------------------- ratios


def _blocks_sql(source: str, k: int) -> str:
    return f"""SELECT seq_id, pos // {k} AS block_id, count(*) AS n, bit_or(value) AS top, CAST(sum({EFF_BYTES}) AS BIGINT) AS kept FROM ({source}) GROUP BY seq_id, pos // {k}"""


def _block_bits_sql(codec: Codec) -> str:
    k = codec.k
    if codec.name == "lane_byte_trim":
        return f"(2 * {k} + 8 * (kept + {k} - n))"
    if codec.name == "shared_gamma":
        return f"(length(bin(top)) - 1 + {k} * length(bin(top)))" if codec.accounting == "bare" else f"({k + 1} * length(bin(top)))"
    return f"(CASE WHEN top = 0 THEN 1 ELSE {k + 1} * length(bin(top)) + 1 END)"


def ratio_sql(codec: Codec, source: str) -> str:
    if codec.name in cost.BLOCK_CODES:
        inner = f"SELECT seq_id, CAST(sum(n) AS BIGINT) AS n, CAST(sum({_block_bits_sql(codec)}) AS BIGINT) AS bits FROM ({_blocks_sql(source, codec.k)}) GROUP BY seq_id"
    else:
        one = {"byte_trim": f"2 + 8 * ({EFF_BYTES})", "plain": "32", "elias_gamma": f"2 * length(bin(value + {int(codec.transform == 'plus_one')})) - 1"}[codec.name]
        inner = f"SELECT seq_id, count(*) AS n, CAST(sum({one}) AS BIGINT) AS bits FROM ({source}) GROUP BY seq_id"
    return f"SELECT seq_id, '{codec.name}' AS codec, n, bits, bits / (n * 32.0::DOUBLE) AS ratio FROM ({inner})"


BYTE_CODECS = {"byte_trim": Codec("byte_trim"), "lane_byte_trim": Codec("lane_byte_trim")}
BIT_CODECS = {"elias_gamma": Codec("elias_gamma", transform="plus_one"), "shared_gamma": Codec("shared_gamma"), "shared_gamma0": Codec("shared_gamma0")}


def _ratio_query(codec: Codec, name: str, in_order: bool):
    def run(spark, sf_dir):
        blocks = codec.name in cost.BLOCK_CODES
        return cost.compression_ratio(sequence(spark, sf_dir, name, in_order) if blocks else unplaced(spark, sf_dir, name), codec)

    return run, ratio_sql(codec, seq_sql(name, in_order))


for _codecs, _low, _high in ((BYTE_CODECS, "total", "linenumber"), (BIT_CODECS, "partkey", "discount")):
    for _name, _codec in _codecs.items():
        for _level, _seq in (("low", _low), ("high", _high)):
            for _order in ("natural", "sorted"):
                _key = f"ratio_{_name}_{_level}_{_order}"
                QUERIES[_key], ORACLE_SQL[_key] = _ratio_query(_codec, _seq, _order == "sorted")

REPORTED = ("linenumber", "quantity", "discount", "partkey", "orderkey", "price", "custkey", "total", "user", "cents", "nchars", "toxic", "turn")
DERIVED = ("quantity", "discount", "price", "total", "cents")
REPORT_CODECS = (Codec("plain"), Codec("byte_trim"), BIT_CODECS["elias_gamma"], *(Codec(c, k=k) for c in ("shared_gamma", "shared_gamma0") for k in (1, 2, 4, 8, 16)))


def report(df: DataFrame, codecs) -> DataFrame:
    """(codec, k, seq_id, n, bits, ratio) of every codec on every sequence."""
    rows = [cost.compression_ratio(df, c).select("codec", F.lit(c.k).alias("k"), "seq_id", "n", "bits", "ratio") for c in codecs]
    return reduce(DataFrame.unionByName, rows)


def _report_sql(names, codecs) -> str:
    return " UNION ALL ".join(f"SELECT codec, {c.k} AS k, seq_id, n, bits, ratio FROM ({ratio_sql(c, 'SELECT * FROM seqs')})" for c in codecs)


@query("codec_report", f"WITH seqs AS MATERIALIZED ({all_sql((*INTEGER_COLUMNS, *DERIVED))}) {_report_sql((), REPORT_CODECS)}")
def codec_report(spark, sf_dir):
    """Every code on every integer column of every table and on the derived ones; one sort places all, one pass has all costs."""
    return one_pass_report(sequences(spark, sf_dir, (*INTEGER_COLUMNS, *DERIVED)))


@query("report_grouping_sets", f"WITH seqs AS MATERIALIZED ({all_sql(('custkey', 'toxic'))}), r AS ({_report_sql((), REPORT_CODECS)}) "
    "SELECT codec, k, seq_id, CAST(sum(bits) AS BIGINT) AS bits FROM r GROUP BY GROUPING SETS ((codec, k), (codec, seq_id), ())")
def report_grouping_sets(spark, sf_dir):
    rows = one_pass_report(sequences(spark, sf_dir, ("custkey", "toxic")))
    c, k, s = F.col("codec"), F.col("k"), F.col("seq_id")
    return rows.groupingSets([[c, k], [c, s], []], c, k, s).agg(F.sum("bits").alias("bits"))


@query(
    "cost_with_nulls",
    f"WITH kept AS (SELECT 'custkey' AS seq_id, pos // 1000 * 1000 + row_number() OVER (PARTITION BY pos // 1000 ORDER BY pos) - 1 AS pos, value FROM ({seq_sql('custkey')}) WHERE pos % 7 <> 0) "
    f"SELECT seq_id, codec, n, bits, ratio, bits AS coded_bits FROM ({ratio_sql(Codec('shared_gamma'), 'SELECT * FROM kept')})",
)
def cost_with_nulls(spark, sf_dir):
    """The cost of a sequence with nulls beside the bits of its chunks; they are the same."""
    df = materialize(sequence(spark, sf_dir, "custkey").withColumn("value", F.when(F.col("pos") % 7 != 0, F.col("value"))))
    coded = chunkstore.stored_bits(chunkstore.encode(df, Codec("shared_gamma"), chunk_values=1000)).select("seq_id", F.col("code_bits").alias("coded_bits"))
    return cost.compression_ratio(df, Codec("shared_gamma"), chunk_values=1000).join(coded, "seq_id")


@query(
    "codec_report_cube",
    f"WITH seqs AS MATERIALIZED ({all_sql(('custkey', 'total', 'toxic'))}), r AS ({_report_sql((), (Codec('plain'), Codec('byte_trim'), Codec('shared_gamma')))}) "
    "SELECT codec, seq_id, CAST(sum(n) AS BIGINT) AS n, CAST(sum(bits) AS BIGINT) AS bits FROM r GROUP BY CUBE (codec, seq_id)",
)
def codec_report_cube(spark, sf_dir):
    rows = report(materialize(sequences(spark, sf_dir, ("custkey", "total", "toxic"))), (Codec("plain"), Codec("byte_trim"), Codec("shared_gamma")))
    return rows.cube("codec", "seq_id").agg(F.sum("n").alias("n"), F.sum("bits").alias("bits"))


@query(
    "bare_vs_separator_bits",
    f"SELECT s.n, s.bits AS separator_bits, b.bits AS bare_bits FROM ({ratio_sql(Codec('shared_gamma', k=2), seq_sql('linenumber'))}) s, "
    f"({ratio_sql(Codec('shared_gamma', k=2, accounting='bare'), seq_sql('linenumber'))}) b",
)
def bare_vs_separator(spark, sf_dir):
    df = materialize(sequence(spark, sf_dir, "linenumber"))
    s, b = (cost.code_bits(df, Codec("shared_gamma", k=2, accounting=a)) for a in ("separator", "bare"))
    return s.join(b.select("seq_id", F.col("bits").alias("bare_bits")), "seq_id").select("n", F.col("bits").alias("separator_bits"), "bare_bits")


@query("bit_histogram", f"SELECT seq_id, CAST(CASE WHEN value = 0 THEN 0 ELSE {EFF} END AS INT) AS bits, count(*) AS n FROM ({all_sql(('partkey', 'cents', 'toxic'))}) GROUP BY ALL")
def bit_histogram(spark, sf_dir):
    return cost.bit_histogram(reduce(DataFrame.unionByName, [unplaced(spark, sf_dir, n) for n in ("partkey", "cents", "toxic")]))


@query(
    "entropy_bound",
    f"SELECT seq_id, CAST(sum(c) AS BIGINT) AS n, log2(sum(c)) - sum(c * log2(c)) / sum(c) AS entropy FROM (SELECT seq_id, value, count(*) AS c FROM ({all_sql(('discount', 'user'))}) GROUP BY ALL) GROUP BY seq_id",
)
def entropy_bound(spark, sf_dir):
    return cost.entropy_bits(reduce(DataFrame.unionByName, [unplaced(spark, sf_dir, n) for n in ("discount", "user")]))


def _mixed_sql(x: str) -> str:
    """The integer mixer of the generator."""
    for _ in range(2):
        x = f"((xor({x}, {x} >> 16) * 73244475) % 4294967296)"
    return f"xor({x}, {x} >> 16)"


def _best_sql(names, keep: str = "true") -> str:
    parts = [
        f"(SELECT seq_id, count(*) AS n, CAST(sum(2 + 8 * ({EFF_BYTES})) AS BIGINT) AS trim, CAST(max({EFF_BYTES}) AS BIGINT) AS most, CAST(sum(2 * length(bin(value + 1)) - 1) AS BIGINT) AS elias FROM seqs GROUP BY seq_id) v"
    ]
    offers = ["(0, 'lane_byte_trim', 4, trim, 1.0)"]
    rank = 1
    for name in ("shared_gamma", "shared_gamma0"):
        for k in (1, 2, 4, 8):
            alias = f"{name}_{k}"
            parts.append(f"(SELECT seq_id, CAST(sum({_block_bits_sql(Codec(name, k=k))}) AS BIGINT) AS {alias} FROM ({_blocks_sql('SELECT * FROM seqs', k)}) GROUP BY seq_id) q{rank} USING (seq_id)")
            offers.append(f"({rank}, '{name}', {k}, {alias}, 1.0)")
            rank += 1
    offers += [f"({rank}, 'fixed_bytes', 1, n * most * 8, 1.0)", f"({rank + 1}, 'plain', 1, n * 32, 1.0)", f"({rank + 2}, 'elias_gamma', 1, elias, 1.1)"]
    union = " UNION ALL ".join(
        f"SELECT seq_id, n, {o[1:-1].split(', ')[0]} AS rank, {o[1:-1].split(', ')[1]} AS codec, {o[1:-1].split(', ')[2]} AS k, {o[1:-1].split(', ')[3]} AS bits, CAST({o[1:-1].split(', ')[4]} AS DOUBLE) AS penalty FROM costs"
        for o in offers
    )
    return f"""WITH seqs AS MATERIALIZED (SELECT * FROM ({all_sql(names)}) WHERE {keep}), costs AS MATERIALIZED (SELECT * FROM {' JOIN '.join(parts)}), offers AS ({union}),
ranked AS (SELECT *, row_number() OVER (PARTITION BY seq_id ORDER BY bits * penalty, rank) AS place FROM offers)
SELECT seq_id, codec, k, CAST(bits AS BIGINT) AS est_bits, bits / (n * 32.0::DOUBLE) AS ratio FROM ranked WHERE place = 1"""


@query("best_codec_per_column", _best_sql(REPORTED))
def best_codec(spark, sf_dir):
    return choose_codec(sequences(spark, sf_dir, REPORTED))


@query("choose_codec_sampled", _best_sql(("partkey", "price"), f"{_mixed_sql('(pos // 8)')} % 4 = 0"))
def choose_sampled(spark, sf_dir):
    return choose_codec(sequences(spark, sf_dir, ("partkey", "price")), sample_mod=4)


# ---------------------------------------------------------------- Zipf

ZS = (0.8, 1.1, 1.25, 1.75)


def _zipf_sql(z: float, base: int) -> str:
    steps = " + ".join(f"CAST(u >= {t} AS BIGINT)" for t in thresholds(z)[:-1])
    return f"""SELECT pos, span + w % span - {1 - base} AS value FROM (SELECT pos, w, CAST(pow(2, {steps}) AS BIGINT) AS span
FROM (SELECT pos, xor(u, u >> 16) AS u, xor(w, w >> 16) AS w FROM (SELECT pos, (xor(u, u >> 16) * 73244475) % 4294967296 AS u, (xor(w, w >> 16) * 73244475) % 4294967296 AS w
FROM (SELECT pos, (xor(u, u >> 16) * 73244475) % 4294967296 AS u, (xor(w, w >> 16) * 73244475) % 4294967296 AS w
FROM (SELECT event_id AS pos, (event_id + 1) % 4294967296 AS u, (event_id + 16777217) % 4294967296 AS w FROM events)))))"""


def _zipf_events(spark, sf_dir, z: float, base: int) -> DataFrame:
    ids = load(spark, sf_dir, "events").select(F.col("event_id").alias("pos"))
    return ids.select("pos", (dyadic_rank(F.col("pos"), z) - (1 - base)).alias("value"))


@query("zipf_sample", " UNION ALL ".join(f"SELECT {z}::DOUBLE AS z, pos, value FROM ({_zipf_sql(z, 1)})" for z in ZS))
def zipf_sample(spark, sf_dir):
    return reduce(DataFrame.unionByName, [_zipf_events(spark, sf_dir, z, 1).select(F.lit(z).alias("z"), "pos", "value") for z in ZS])


def _table_sources():
    for z in ZS:
        for base in (0, 1):
            yield z, base, f"z{z}_base{base}"


_ZIPF_CODECS = (Codec("byte_trim"), Codec("lane_byte_trim"), *BIT_CODECS.values())
_ZIPF_SOURCE = " UNION ALL ".join(
    f"SELECT '{n}_{o}' AS seq_id, row_number() OVER (ORDER BY {'value' if o == 'sorted' else 'pos'}) - 1 AS pos, value FROM ({_zipf_sql(z, b)})"
    for z, b, n in _table_sources() for o in ("natural", "sorted")
)


@query("zipf_ratio_table", f"WITH seqs AS MATERIALIZED ({_ZIPF_SOURCE}) " + _report_sql((), _ZIPF_CODECS))
def zipf_ratio_table(spark, sf_dir):
    """Ratios of all codes on generated data of low and high potential, natural and sorted, from rank 1 and from 0."""
    parts = []
    for z, base, name in _table_sources():
        rows = _zipf_events(spark, sf_dir, z, base)
        for order in ("natural", "sorted"):
            parts.append(rows.select(F.lit(f"{name}_{order}").alias("seq_id"), F.col("pos" if order == "natural" else "value").alias("by"), "value"))
    placed = with_position(reduce(DataFrame.unionByName, parts), ["by"], ["seq_id"]).select("seq_id", "pos", "value")
    sums = costs(placed, (4,))
    offers = [("byte_trim", F.col("trim")), ("elias_gamma", F.col("elias")), ("shared_gamma", F.col("shared_gamma_4")), ("shared_gamma0", F.col("shared_gamma0_4"))]
    offers.append(("lane_byte_trim", F.col("trim") + F.pmod(-F.col("n"), F.lit(4)) * 10))  # tail lanes pay ten bits each
    each = F.explode(F.array(*[F.struct(F.lit(c).alias("codec"), bits.cast("long").alias("bits")) for c, bits in offers]))
    rows = sums.select("seq_id", "n", each.alias("o"))
    return rows.select("o.codec", F.lit(4).alias("k"), "seq_id", "n", "o.bits", (F.col("o.bits") / (F.col("n") * F.lit(32.0))).alias("ratio"))


CURVE_ZS = (0.0, 0.5, 0.75, 0.8, 1.0, 1.1, 1.25, 1.5, 1.75, 2.0)
CURVE_CODECS = (Codec("plain"), Codec("byte_trim"), Codec("elias_gamma"), Codec("shared_gamma", k=2), Codec("shared_gamma"), Codec("shared_gamma", k=8), Codec("shared_gamma0"))


_CURVE_VALUES = "total"


def _curve_sql(zs: str) -> str:
    """Expected lengths under a Zipf law over the table's rows: a row's rank is its value + 1."""
    table, expression, _ = SEQUENCES[_CURVE_VALUES]
    codes = ", ".join(f"('{c.name}', {c.k}, {0 if c.name.startswith('shared') else 1})" for c in CURVE_CODECS)
    return f"""WITH zs AS ({zs}), codes(codec, k, base) AS (VALUES {codes}),
rows AS (SELECT value, base, CASE WHEN value + base = 0 THEN 0 ELSE length(bin(value + base)) END AS b FROM (SELECT {expression} AS value FROM {table}), (SELECT unnest([0, 1]) AS base)),
weights AS (SELECT z, base, b, sum(pow(value + 1.0::DOUBLE, -z)) AS w FROM rows, zs GROUP BY z, base, b),
masses AS (SELECT z, base, b, w / sum(w) OVER (PARTITION BY z, base) AS m FROM weights),
reach AS (SELECT *, sum(m) OVER (PARTITION BY z, base ORDER BY b) AS f FROM masses),
spread AS (SELECT codec, k, z, in_order, b, greatest(b, 1) AS one,
  CASE WHEN in_order OR NOT starts_with(codec, 'shared') THEN m ELSE pow(f, k) - pow(greatest(f - m, 0), k) END AS p
  FROM reach JOIN codes USING (base), (SELECT unnest([false, true]) AS in_order)),
curve AS (SELECT codec, k, z, in_order, sum(p * CASE codec WHEN 'plain' THEN 32.0::DOUBLE
  WHEN 'byte_trim' THEN 2 + 8 * ((one + 7) // 8) WHEN 'elias_gamma' THEN 2 * b - 1 WHEN 'shared_gamma' THEN (k + 1) * one / k::DOUBLE ELSE ((k + 1) * b + 1) / k::DOUBLE END) AS bits
  FROM spread GROUP BY ALL) """


@query("expected_bits_curve", _curve_sql(f"SELECT unnest([{', '.join(f'{z}::DOUBLE' for z in CURVE_ZS)}]) AS z") + "SELECT codec, k, z, in_order, round(bits, 6) AS bits, round(bits / 32, 6) AS ratio FROM curve")
def expected_bits_curve(spark, sf_dir):
    """Expected lengths over z, with the orders' totals as ranks."""
    rows = cost.expected_of(cost.class_weights(unplaced(spark, sf_dir, _CURVE_VALUES), CURVE_ZS), CURVE_CODECS)
    return rows.withColumns({"bits": F.round("bits", 6), "ratio": F.round("ratio", 6)})


SAMPLED_ZS = (0.5, 0.75, 1.0, 1.25, 1.5, 1.75, 2.0)
_SAMPLED_SOURCE = " UNION ALL ".join(f"SELECT 'z{z}' AS seq_id, row_number() OVER (ORDER BY pos) - 1 AS pos, value FROM ({_zipf_sql(z, 0)})" for z in SAMPLED_ZS)
_SAMPLED_CODECS = (Codec("plain"), Codec("byte_trim"), BIT_CODECS["elias_gamma"], *(Codec(c, k=k) for c in ("shared_gamma", "shared_gamma0") for k in (1, 2, 4, 8)))


@query("sampled_bits_curve", f"WITH seqs AS MATERIALIZED ({_SAMPLED_SOURCE}) SELECT codec, k, seq_id, n, bits, bits / n::DOUBLE AS bits_per_value FROM ({_report_sql((), _SAMPLED_CODECS)})")
def sampled_bits_curve(spark, sf_dir):
    """Mean code lengths of generated values over z, beside the model of ``expected_bits_curve``."""
    parts = [_zipf_events(spark, sf_dir, z, 0).select(F.lit(f"z{z}").alias("seq_id"), F.col("pos").alias("by"), "value") for z in SAMPLED_ZS]
    placed = with_position(reduce(DataFrame.unionByName, parts), ["by"], ["seq_id"]).select("seq_id", "pos", "value")
    return one_pass_report(placed, (1, 2, 4, 8)).select("codec", "k", "seq_id", "n", "bits", (F.col("bits") / F.col("n")).alias("bits_per_value"))


@query(
    "break_even",
    _curve_sql(f"SELECT range / 100::DOUBLE AS z FROM range({cost.GRID[0]}, {cost.GRID[1] + 1})")
    + "SELECT codec, k, min(z) FILTER (bits / 32 < 1) AS z FROM curve WHERE NOT in_order AND codec <> 'plain' GROUP BY codec, k",
)
def break_even(spark, sf_dir):
    """Least z at which each code pays, with the orders' totals as ranks; the lowest z of the grid if it pays at any."""
    return cost.break_even_of(unplaced(spark, sf_dir, _CURVE_VALUES), CURVE_CODECS[1:])


# ---------------------------------------------------------------- stored chunks

STORED = {
    "plain": Codec("plain"), "fixed_bytes": Codec("fixed_bytes"), "byte_trim": Codec("byte_trim", mask_batch=4), "lane_byte_trim": Codec("lane_byte_trim"),
    "elias_gamma": Codec("elias_gamma", transform="plus_one"), "shared_gamma": Codec("shared_gamma"), "shared_gamma0": Codec("shared_gamma0"),
}
_TRIPS = ("custkey", "turn", "toxic")


def _roundtrip_query(codec: Codec, engine: str, chunk_values: int = 4096):
    def run(spark, sf_dir):
        chunks = chunkstore.encode(sequences(spark, sf_dir, _TRIPS), codec, engine, chunk_values)
        return chunkstore.decode(chunks, "vector" if engine == "catalyst" else engine)

    return run


for _name, _codec in STORED.items():
    for _engine in chunkstore.ENGINES:
        if _engine == "catalyst" and _name not in cost.BLOCK_CODES:
            continue
        QUERIES[f"roundtrip_{_name}_{_engine}"] = _roundtrip_query(_codec, _engine)
        ORACLE_SQL[f"roundtrip_{_name}_{_engine}"] = all_sql(_TRIPS)
for _b in (1, 2, 4, 8):
    QUERIES[f"roundtrip_mask_batch_{_b}"] = _roundtrip_query(Codec("lane_byte_trim", mask_batch=_b), "vector")
    ORACLE_SQL[f"roundtrip_mask_batch_{_b}"] = all_sql(_TRIPS)
for _name, _codec in (("width64", Codec("lane_byte_trim", width=64)), ("k8", Codec("lane_byte_trim", k=8)), ("k16", Codec("lane_byte_trim", k=16)), ("zigzag_gap", Codec("shared_gamma", transform="zigzag_gap"))):
    QUERIES[f"roundtrip_{_name}"] = _roundtrip_query(_codec, "vector")
    ORACLE_SQL[f"roundtrip_{_name}"] = all_sql(_TRIPS)


for _name, _codec in (STORED | {"bit_pack": Codec("bit_pack")}).items():

    def _all_trip(spark, sf_dir, codec=_codec):
        return chunkstore.decode(chunkstore.encode(sequences(spark, sf_dir, INTEGER_COLUMNS), codec))

    def _all_sums(spark, sf_dir, codec=_codec):
        chunks = materialize(chunkstore.encode(sequences(spark, sf_dir, INTEGER_COLUMNS), codec))
        both = [chunkstore.sum_encoded(chunks, e).select("seq_id", F.col("n").alias(f"n_{e}"), F.col("total").cast("long").alias(e)) for e in ("vector", "scalar")]
        return both[0].join(both[1], "seq_id").withColumn("mean", F.col("vector") / F.col("n_vector"))

    QUERIES[f"roundtrip_all_{_name}"] = _all_trip
    ORACLE_SQL[f"roundtrip_all_{_name}"] = all_sql(INTEGER_COLUMNS)
    QUERIES[f"sum_all_{_name}"] = _all_sums
    ORACLE_SQL[f"sum_all_{_name}"] = (
        "SELECT seq_id, count(*) AS n_vector, count(*) AS n_scalar, CAST(sum(value) AS BIGINT) AS vector, CAST(sum(value) AS BIGINT) AS scalar, sum(value) / count(*)::DOUBLE AS mean "
        f"FROM ({all_sql(INTEGER_COLUMNS)}) GROUP BY seq_id"
    )

_EDGE_VALUES = {32: (0, 1, 255, 256, 2**31, 2**32 - 1), 64: (0, 1, 2**32, 2**53 + 1, 2**62, 2**63 - 1)}


_EDGE_ORDERS = {"mixed": "c_custkey", "ascending": "value"}


def _edge_value(width: int) -> str:
    """A customer's nation key, from 0 on, above one of the edges or below the last one, by the customer's key."""
    *edges, top = _EDGE_VALUES[width]
    cases = " ".join(f"WHEN {i} THEN CAST({v} AS BIGINT) + c_nationkey" for i, v in enumerate(edges))
    return f"CASE c_custkey % {len(edges) + 1} {cases} ELSE CAST({top} AS BIGINT) - c_nationkey END"


def _edge_sequences(spark, sf_dir) -> DataFrame:
    """(seq_id, pos, value) of the customers: the edges of both widths, ascending and in an order with falls."""
    customers = load(spark, sf_dir, "customer")
    parts = []
    for width in _EDGE_VALUES:
        rows = customers.select("c_custkey", F.expr(_edge_value(width)).alias("value"))
        parts += [rows.select(F.lit(f"{width} {name}").alias("seq_id"), F.col(by).alias("by"), "value") for name, by in _EDGE_ORDERS.items()]
    return with_position(reduce(DataFrame.unionByName, parts), ["by", "value"], ["seq_id"]).select("seq_id", "pos", "value")


def _domain_query(name: str, chunk_values: int = 1024):
    transforms = [t for t in TRANSFORMS if not (name == "elias_gamma" and t != "plus_one")]

    def run(spark, sf_dir):
        edges = materialize(chunkstore.chunked(_edge_sequences(spark, sf_dir), chunk_values))  # dealt out once for all trips
        out = []
        for kind in transforms:
            for width in _EDGE_VALUES:
                some = edges.where(F.col("seq_id").startswith(f"{width} ascending" if kind == "gap" else f"{width} "))
                for engine in ("vector", "scalar"):
                    back = chunkstore.decode(chunkstore.encode(some, Codec(name, width=width, transform=kind), engine, chunk_values, presorted=True), engine)
                    out.append(back.select(F.lit(kind).alias("transform"), F.lit(engine).alias("engine"), "seq_id", "pos", "value"))
        return reduce(DataFrame.unionByName, out)

    edges = " UNION ALL ".join(
        f"(SELECT '{width} {order}' AS seq_id, row_number() OVER (ORDER BY {by}, value) - 1 AS pos, value FROM (SELECT c_custkey, {_edge_value(width)} AS value FROM customer))"
        for width in _EDGE_VALUES for order, by in _EDGE_ORDERS.items()
    )
    kinds = ", ".join(f"'{t}'" for t in transforms)
    sql = f"""SELECT transform, engine, seq_id, pos, value FROM ({edges}), (SELECT unnest([{kinds}]) AS transform), (SELECT unnest(['vector', 'scalar']) AS engine)
WHERE transform <> 'gap' OR contains(seq_id, 'ascending')"""
    return run, sql


for _name in NAMES:
    QUERIES[f"roundtrip_domain_{_name}"], ORACLE_SQL[f"roundtrip_domain_{_name}"] = _domain_query(_name)

for _name in ("plain", "byte_trim", "lane_byte_trim", "shared_gamma", "shared_gamma0"):

    def _decode_catalyst(spark, sf_dir, codec=Codec(_name)):
        return chunkstore.decode(chunkstore.encode(sequences(spark, sf_dir, _TRIPS), codec, chunk_values=256, presorted=True), "catalyst")

    def _sum_catalyst(spark, sf_dir, codec=Codec(_name)):
        chunks = chunkstore.encode(sequences_in_parts(spark, sf_dir, _TRIPS), codec, "catalyst", chunk_values=256, part="part")
        return chunkstore.sum_encoded(chunks, "catalyst").withColumn("total", F.col("total").cast("long"))

    QUERIES[f"decode_catalyst_{_name}"] = _decode_catalyst
    ORACLE_SQL[f"decode_catalyst_{_name}"] = all_sql(_TRIPS)
    QUERIES[f"sum_catalyst_{_name}"] = _sum_catalyst
    ORACLE_SQL[f"sum_catalyst_{_name}"] = f"SELECT seq_id, count(*) AS n, CAST(sum(value) AS BIGINT) AS total FROM ({all_sql(_TRIPS)}) GROUP BY seq_id"


@query("encode_catalyst_elias_gamma", all_sql(_TRIPS))
def encode_catalyst_elias(spark, sf_dir):
    """Codewords put together by built-in functions, read back by the kernel."""
    return chunkstore.decode(chunkstore.encode(sequences_in_parts(spark, sf_dir, _TRIPS), STORED["elias_gamma"], "catalyst", chunk_values=256, part="part"))


@query(
    "dictionary_ranks",
    "SELECT event_id, event_type, r AS rank, r AS back FROM events JOIN (SELECT event_type, row_number() OVER (ORDER BY count(*) DESC, event_type) - 1 AS r FROM events GROUP BY event_type) USING (event_type)",
)
def dictionary_ranks(spark, sf_dir):
    """Strings as ranks by frequency, coded and read back."""
    events = load(spark, sf_dir, "events").select("event_id", "event_type")
    ranked = materialize(with_ranks(events, "event_type"))
    placed = with_position(ranked, ["event_id"])
    values = placed.select(F.lit("event_type").alias("seq_id"), "pos", F.col("rank").alias("value"))
    back = chunkstore.decode(chunkstore.encode(values, Codec("shared_gamma0"), chunk_values=4096)).select("pos", F.col("value").alias("back"))
    return placed.join(back, "pos").select("event_id", "event_type", "rank", "back")


@query("roundtrip_sorted_gap", f"SELECT pos, value FROM ({seq_sql('orderkey', True)})")
def roundtrip_sorted_gap(spark, sf_dir):
    codec = Codec("shared_gamma0", transform="gap")
    return chunkstore.decode(chunkstore.encode(sequence(spark, sf_dir, "orderkey", True), codec, chunk_values=4096)).select("pos", "value")


@query("roundtrip_nulls", f"SELECT pos, CASE WHEN pos % 7 <> 0 THEN value END AS value FROM ({seq_sql('custkey')})")
def roundtrip_nulls(spark, sf_dir):
    df = sequence(spark, sf_dir, "custkey").withColumn("value", F.when(F.col("pos") % 7 != 0, F.col("value")))
    return chunkstore.decode(chunkstore.encode(df, Codec("shared_gamma"), chunk_values=1000)).select("pos", "value")


@query(
    "encode_sorted",
    f"SELECT seq_id, count(*) AS n, CAST(sum(5 * length(bin(top))) AS BIGINT) AS code_bits FROM (SELECT seq_id, bit_or(value) AS top, pos // 4 AS b FROM ({seq_sql('partkey', True)}) GROUP BY seq_id, pos // 4) GROUP BY seq_id",
)
def encode_sorted(spark, sf_dir):
    """Blocks written in sorted order cost what the sorted sequence costs."""
    chunks = chunkstore.encode(sequence(spark, sf_dir, "partkey"), Codec("shared_gamma"), chunk_values=4096, order_by=["value"])
    return chunkstore.stored_bits(chunks).select("seq_id", F.expr("CAST(ceil(n / 4) AS BIGINT)").alias("n"), "code_bits")


@query("roundtrip_reordered", all_sql(("custkey", "turn", "partkey")))
def roundtrip_reordered(spark, sf_dir):
    """Values coded in sorted order, and put back by the companion sequence of old positions."""
    rows = sequences(spark, sf_dir, ("custkey", "turn", "partkey"))
    return chunkstore.decode_reordered(materialize(chunkstore.encode_reordered(rows, Codec("shared_gamma"), chunk_values=4096)))


@query(
    "chunk_ntiles",
    f"WITH c AS (SELECT pos // 1024 AS chunk_id, min(pos) AS first_pos, max(value) AS most FROM ({seq_sql('partkey')}) GROUP BY 1) "
    "SELECT chunk_id, CAST(ntile(4) OVER (ORDER BY chunk_id) AS INT) AS quarter, first_value(first_pos) OVER (PARTITION BY chunk_id // 8 ORDER BY chunk_id) AS base, most FROM c",
)
def chunk_ntiles(spark, sf_dir):
    """Quarters of a chunk table and the base of each group of eight chunks; the windows see chunk rows, not values."""
    chunks = chunkstore.encode(sequence(spark, sf_dir, "partkey"), Codec("shared_gamma"), chunk_values=1024)
    base = F.first_value("first_pos").over(Window.partitionBy(F.expr("chunk_id div 8")).orderBy("chunk_id")).alias("base")
    placed = with_position(chunks.select("chunk_id", base, F.col("max_value").alias("most")), ["chunk_id"])
    n = placed.count()
    # The first n % 4 quarters hold one chunk more; a chunk's place tells its quarter, so no window sees all chunks.
    size, more = divmod(n, 4)
    quarter = F.when(F.col("pos") < more * (size + 1), F.expr(f"pos div {size + 1}")).otherwise(more + F.expr(f"(pos - {more * (size + 1)}) div {max(size, 1)}")) + 1
    return placed.select("chunk_id", quarter.cast("int").alias("quarter"), "base", "most")


@query("verify_roundtrip", "SELECT 0::BIGINT AS mismatches")
def verify_roundtrip(spark, sf_dir):
    return chunkstore.verify_roundtrip(sequences(spark, sf_dir, _TRIPS), Codec("shared_gamma", k=8), chunk_values=1000).agg(F.count(F.lit(1)).alias("mismatches"))


_SUMMED = ("custkey", "total", "quantity")


def _sum_query(codec: Codec, engine: str = "vector"):
    def run(spark, sf_dir):
        chunks = chunkstore.encode(sequences(spark, sf_dir, _SUMMED), codec, chunk_values=4096)
        return chunkstore.sum_encoded(chunks, engine).withColumn("total", F.col("total").cast("long"))

    return run


for _name, _codec in STORED.items():
    QUERIES[f"sum_compressed_{_name}"] = _sum_query(_codec)
    ORACLE_SQL[f"sum_compressed_{_name}"] = f"SELECT seq_id, count(*) AS n, CAST(sum(value) AS BIGINT) AS total FROM ({all_sql(_SUMMED)}) GROUP BY seq_id"


@query("sum_compressed_range", f"SELECT seq_id, count(*) AS n, CAST(sum(value) AS BIGINT) AS total FROM ({all_sql(_SUMMED)}) WHERE value BETWEEN 20 AND 4000 GROUP BY seq_id")
def sum_compressed_range(spark, sf_dir):
    chunks = chunkstore.encode(sequences(spark, sf_dir, _SUMMED), Codec("shared_gamma"), chunk_values=4096)
    return chunkstore.sum_encoded(chunks, low=20, high=4000).withColumn("total", F.col("total").cast("long"))


@query(
    "sum_groupby_compressed",
    "SELECT CAST(ascii(l_returnflag) AS BIGINT) AS flag, count(*) AS n, CAST(sum(round(l_quantity)) AS BIGINT) AS total FROM lineitem WHERE round(l_quantity) BETWEEN 10 AND 30 GROUP BY 1",
)
def sum_groupby_compressed(spark, sf_dir):
    rows = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", F.round("l_quantity").cast("long").alias("quantity"), F.ascii("l_returnflag").cast("long").alias("flag"))
    table = CompressedTable.from_df(with_position(rows, ["l_orderkey", "l_linenumber"]), ["quantity", "flag"], Codec("shared_gamma"), 8192)
    return table.where("quantity", 10, 30).group_by("flag").sum("quantity").withColumn("total", F.col("total").cast("long"))


@query("range_scan_zone_map", f"SELECT pos, value FROM ({seq_sql('orderkey', True)}) WHERE value BETWEEN 100 AND 700")
def range_scan_zone_map(spark, sf_dir):
    chunks = chunkstore.encode(sequence(spark, sf_dir, "orderkey", True), Codec("shared_gamma"), chunk_values=1024)
    return chunkstore.decode(chunks.where(chunk_filter(100, 700))).where("value between 100 and 700").select("pos", "value")


@query("slice_positions", f"SELECT pos, value FROM ({seq_sql('total')}) WHERE pos >= 1000 AND pos < 2500")
def slice_positions(spark, sf_dir):
    return chunkstore.decode(chunkstore.encode(sequence(spark, sf_dir, "total"), Codec("byte_trim"), chunk_values=512), positions=(1000, 2500)).select("pos", "value")


@query("zone_map_metadata", f"SELECT seq_id, count(*) AS n, min(value) AS min_value, max(value) AS max_value FROM ({all_sql(_SUMMED)}) GROUP BY seq_id")
def zone_map_metadata(spark, sf_dir):
    return metadata_only(chunkstore.encode(sequences(spark, sf_dir, _SUMMED), Codec("lane_byte_trim"), chunk_values=4096))


@query("setops_roundtrip", f"SELECT 0::BIGINT AS missing, 0::BIGINT AS extra, count(*) AS common FROM ({seq_sql('custkey')})")
def setops_roundtrip(spark, sf_dir):
    a = materialize(sequence(spark, sf_dir, "custkey"))
    b = chunkstore.decode(chunkstore.encode(a, Codec("shared_gamma"), chunk_values=1000))
    count = lambda df, name: df.agg(F.count(F.lit(1)).alias(name)).withColumn("one", F.lit(1))
    parts = [count(a.exceptAll(b), "missing"), count(b.exceptAll(a), "extra"), count(a.intersect(b), "common")]
    return reduce(lambda x, y: x.join(y, "one"), parts).drop("one")


def _stored_sql() -> str:
    out = []
    for name, c in STORED.items():
        source = f"SELECT seq_id || '/' || (pos // 4096) AS seq_id, pos % 4096 AS pos, value FROM ({seq_sql('partkey')})"
        if name == "fixed_bytes":
            bits = f"SELECT sum(b) AS b FROM (SELECT 8 * count(*) * max({EFF_BYTES}) AS b FROM ({source}) GROUP BY seq_id)"
        else:
            bits = f"SELECT sum(bits) AS b FROM ({ratio_sql(c, source)})"
        for task in ("compress", "decompress", "sum"):
            out.append(f"SELECT '{task}' AS task, '{name}' AS codec, (SELECT count(*) FROM lineitem) AS n, CAST(b AS BIGINT) AS code_bits, "
                       f"{'0::BIGINT' if task == 'compress' else '(SELECT CAST(sum(l_partkey) AS BIGINT) FROM lineitem)'} AS total FROM ({bits})")  # fmt: skip
    return " UNION ALL ".join(out)


@query("task_rows", _stored_sql())
def task_rows(spark, sf_dir):
    """The three tasks with every code: numbers of values, code bits and sums; times go to the bench alone."""
    df = materialize(sequence(spark, sf_dir, "partkey"))
    out = []
    for name, codec in STORED.items():
        chunks = materialize(chunkstore.encode(df, codec, chunk_values=4096))
        totals = chunks.agg(F.sum(F.col("n").cast("long")).alias("n"), F.sum("code_bits").alias("code_bits"))
        row = lambda task: [F.lit(task).alias("task"), F.lit(name).alias("codec"), "n", "code_bits"]  # noqa: E731, B023
        out.append(totals.select(*row("compress"), F.lit(0).cast("long").alias("total")))
        back = chunkstore.decode(chunks).agg(F.sum("value").alias("total"))
        summed = chunkstore.sum_encoded(chunks).select(F.col("total").cast("long").alias("total"))
        for task, t in (("decompress", back), ("sum", summed)):
            out.append(totals.withColumn("one", F.lit(1)).join(t.withColumn("one", F.lit(1)), "one").select(*row(task), "total"))
    return reduce(DataFrame.unionByName, out)


for _engine in ("vector", "scalar", "catalyst"):

    def _plain(spark, sf_dir, engine=_engine):
        df = unplaced(spark, sf_dir, "partkey")
        copied = copy_plain(df, engine).agg(F.count("value").alias("n"), F.sum("value").alias("copied"))
        total = sum_plain(df, engine).select(F.col("total").cast("long").alias("total"))
        return copied.withColumn("one", F.lit(1)).join(total.withColumn("one", F.lit(1)), "one").drop("one")

    QUERIES[f"plain_baseline_{_engine}"] = _plain
    ORACLE_SQL[f"plain_baseline_{_engine}"] = "SELECT count(*) AS n, CAST(sum(l_partkey) AS BIGINT) AS copied, CAST(sum(l_partkey) AS BIGINT) AS total FROM lineitem"

# ---------------------------------------------------------------- windows and top-k


@query(
    "running_offsets",
    f"WITH b AS ({_blocks_sql(seq_sql('partkey'), 4)}) SELECT block_id // 256 AS chunk_id, block_id, CAST(5 * length(bin(top)) AS BIGINT) AS bits, "
    "CAST(coalesce(sum(length(bin(top))) OVER (PARTITION BY block_id // 256 ORDER BY block_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS lane_offset FROM b",
)
def running_offsets(spark, sf_dir):
    """Bit address of each block in its chunk's lanes."""
    rows = cost.block_cost(sequence(spark, sf_dir, "partkey"), Codec("shared_gamma")).withColumn("chunk_id", F.expr("block_id div 256"))
    w = Window.partitionBy("chunk_id").orderBy("block_id").rowsBetween(Window.unboundedPreceding, -1)
    return rows.select("chunk_id", "block_id", "bits", F.coalesce(F.sum(F.expr("bits div 5")).over(w), F.lit(0)).cast("long").alias("lane_offset"))


@query("gaps_window", f"SELECT pos, value - coalesce(lag(value) OVER (PARTITION BY pos // 4096 ORDER BY pos), value) AS gap FROM ({seq_sql('orderkey', True)})")
def gaps_window(spark, sf_dir):
    rows = with_chunks(sequence(spark, sf_dir, "orderkey", True), 4096)
    before = F.lag("value").over(Window.partitionBy("chunk_id").orderBy("pos"))
    return rows.select("pos", (F.col("value") - F.coalesce(before, F.col("value"))).alias("gap"))


@query(
    "worst_blocks_topk",
    f"SELECT block_id, CAST(5 * length(bin(top)) AS BIGINT) AS bits FROM ({_blocks_sql(seq_sql('cents'), 4)}) ORDER BY bits DESC, block_id LIMIT 20",
)
def worst_blocks(spark, sf_dir):
    rows = cost.block_cost(sequence(spark, sf_dir, "cents"), Codec("shared_gamma"))
    return rows.select("block_id", "bits").orderBy(F.col("bits").desc(), "block_id").limit(20)


@query(
    "moving_ratio",
    f"WITH b AS ({_blocks_sql(seq_sql('cents'), 4)}) SELECT block_id, CAST(sum(5 * length(bin(top))) OVER o AS BIGINT) AS bits FROM b WINDOW o AS (PARTITION BY block_id // 1024 ORDER BY block_id ROWS BETWEEN 7 PRECEDING AND CURRENT ROW)",
)
def moving_ratio(spark, sf_dir):
    rows = cost.block_cost(sequence(spark, sf_dir, "cents"), Codec("shared_gamma"))
    w = Window.partitionBy(F.expr("block_id div 1024")).orderBy("block_id").rowsBetween(-7, 0)
    return rows.select("block_id", F.sum("bits").over(w).alias("bits"))


@query(
    "code_length_quantiles",
    f"SELECT quantile_cont(bits, 0.5) AS median, quantile_cont(bits, 0.9) AS p90, max(bits) AS most FROM (SELECT CAST(2 * length(bin(value + 1)) - 1 AS BIGINT) AS bits FROM ({seq_sql('cents')}))",
)
def code_length_quantiles(spark, sf_dir):
    rows = unplaced(spark, sf_dir, "cents").select(B.value_bits(F.col("value"), BIT_CODECS["elias_gamma"]).alias("bits"))
    return rows.agg(F.percentile("bits", F.lit(0.5)).alias("median"), F.percentile("bits", F.lit(0.9)).alias("p90"), F.max("bits").alias("most"))


@query(
    "approx_distinct_values",
    f"SELECT seq_id, count(DISTINCT value) AS exact, 1 AS near, 1 AS halved FROM ({all_sql(('partkey', 'custkey', 'cents'))}) GROUP BY seq_id",
)
def approx_distinct_values(spark, sf_dir):
    """Exact counts, and whether the approximate count is within a tenth and the approximate median has half of the values on each side."""
    rows = reduce(DataFrame.unionByName, [unplaced(spark, sf_dir, n) for n in ("partkey", "custkey", "cents")])
    about = rows.groupBy("seq_id").agg(F.approx_count_distinct("value", 0.02).alias("about"), F.percentile_approx("value", 0.5).alias("median"))
    counts = rows.groupBy("seq_id", "value").agg(F.count(F.lit(1)).alias("c")).join(F.broadcast(about), "seq_id")  # a row a sequence
    sums = counts.groupBy("seq_id").agg(
        F.count(F.lit(1)).alias("exact"), F.first("about").alias("about"), F.sum("c").alias("n"),
        F.sum(F.when(F.col("value") < F.col("median"), F.col("c")).otherwise(0)).alias("below"), F.sum(F.when(F.col("value") > F.col("median"), F.col("c")).otherwise(0)).alias("above"),
    )
    near = F.abs(F.col("about") - F.col("exact")) <= F.col("exact") * 0.1
    halved = (F.col("below") <= F.col("n") * 0.51) & (F.col("above") <= F.col("n") * 0.51)
    return sums.select("seq_id", "exact", near.cast("int").alias("near"), halved.cast("int").alias("halved"))


@query(
    "report_rollup",
    f"SELECT flag, status, CAST(sum(5 * length(bin(top))) AS BIGINT) AS bits FROM (SELECT l_returnflag AS flag, l_linestatus AS status, bit_or(l_partkey) AS top FROM lineitem GROUP BY l_orderkey, l_returnflag, l_linestatus) GROUP BY ROLLUP (flag, status)",
)
def report_rollup(spark, sf_dir):
    blocks = load(spark, sf_dir, "lineitem").groupBy("l_orderkey", F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("status")).agg(F.bit_or("l_partkey").alias("top"))
    return blocks.rollup("flag", "status").agg(F.sum((B.eff_bits(F.col("top")) * 5).cast("long")).alias("bits"))


def _steps(spark: SparkSession, sf_dir: str, step: int) -> DataFrame:
    """(id): numbers of steps over the orders, and one past their end."""
    return spark.range(load(spark, sf_dir, "orders").count() // step + 2)


@query(
    "range_join_chunks",
    f"WITH c AS (SELECT pos // 512 AS chunk_id, min(pos) AS first_pos, count(*) AS n FROM ({seq_sql('total')}) GROUP BY 1), r AS (SELECT range AS range_id, range * 300 AS low, range * 300 + 450 AS high FROM range((SELECT count(*) // 300 + 2 FROM orders))) "
    "SELECT range_id, chunk_id FROM c JOIN r ON first_pos < high AND first_pos + n > low",
)
def range_join_chunks(spark, sf_dir):
    chunks = chunkstore.encode(sequence(spark, sf_dir, "total"), Codec("shared_gamma"), chunk_values=512).select("seq_id", "chunk_id", "first_pos", "n")
    ranges = _steps(spark, sf_dir, 300).select(F.col("id").alias("range_id"), F.lit("total").alias("seq_id"), (F.col("id") * 300).alias("low"), (F.col("id") * 300 + 450).alias("high"))
    return range_join(chunks, ranges, 512).select("range_id", "chunk_id")


@query(
    "asof_chunk",
    f"WITH c AS (SELECT pos // 512 AS chunk_id, min(pos) AS first_pos FROM ({seq_sql('total')}) GROUP BY 1), p AS (SELECT range * 77 AS \"at\" FROM range((SELECT count(*) // 77 + 2 FROM orders))) SELECT \"at\", chunk_id, first_pos FROM p ASOF LEFT JOIN c ON p.\"at\" >= c.first_pos",
)
def asof(spark, sf_dir):
    chunks = chunkstore.encode(sequence(spark, sf_dir, "total"), Codec("shared_gamma"), chunk_values=512)
    points = _steps(spark, sf_dir, 77).select(F.lit("total").alias("seq_id"), (F.col("id") * 77).alias("at"))
    return asof_chunk(chunks, points).drop("seq_id")


@query("chunk_table_scan", f"SELECT seq_id, pos, value FROM ({seq_sql('custkey')})")
def chunk_table_scan(spark, sf_dir):
    """A chunk table written by buckets of sequences and read back for one of them."""
    folder = _folder(spark, "chunk-table")
    chunkstore.write_chunks(chunkstore.encode(sequences(spark, sf_dir, _TRIPS), Codec("shared_gamma"), chunk_values=1024), folder)
    return chunkstore.decode(chunkstore.read_chunks(spark, folder, "custkey"))


for _format in formats.FORMATS:

    def _saved(spark, sf_dir, fmt=_format):
        folder = _folder(spark, f"chunks-{fmt}")
        formats.save_chunks(chunkstore.encode(sequences(spark, sf_dir, _TRIPS), Codec("shared_gamma"), chunk_values=4096), folder, fmt)
        return chunkstore.decode(formats.load_chunks(spark, folder, fmt))

    QUERIES[f"chunks_in_{_format}"] = _saved
    ORACLE_SQL[f"chunks_in_{_format}"] = all_sql(_TRIPS)


# ---------------------------------------------------------------- lists and bitmaps

_POSTINGS = r"""lists AS (SELECT DISTINCT unnest(regexp_split_to_array(lower(text), '[ \t\n\r]+')) AS term, doc_id FROM documents),
gaps AS (SELECT term AS seq_id, row_number() OVER w - 1 AS pos, doc_id - coalesce(lag(doc_id) OVER w, 0) AS value FROM lists WHERE term <> '' WINDOW w AS (PARTITION BY term ORDER BY doc_id))"""


@query("postings_ratio", f"WITH {_POSTINGS}, r AS ({ratio_sql(Codec('shared_gamma0'), 'SELECT * FROM gaps')}) SELECT count(*) AS terms, CAST(sum(n) AS BIGINT) AS n, CAST(sum(bits) AS BIGINT) AS bits FROM r")
def postings_ratio(spark, sf_dir):
    gaps = postings.posting_gaps(postings.postings(load(spark, sf_dir, "documents")))
    per_term = cost.code_bits(gaps, Codec("shared_gamma0"))
    return per_term.agg(F.count(F.lit(1)).alias("terms"), F.sum("n").alias("n"), F.sum("bits").alias("bits"))


@query("postings_roundtrip", f"WITH {_POSTINGS} SELECT term AS seq_id, doc_id AS value FROM lists WHERE term <> ''")
def postings_roundtrip(spark, sf_dir):
    lists = postings.postings(load(spark, sf_dir, "documents"))
    return chunkstore.decode(postings.encode_postings(lists, chunk_values=256)).select("seq_id", "value")


@query("postings_intersect", f"WITH {_POSTINGS} SELECT doc_id FROM lists WHERE term = 'the' INTERSECT SELECT doc_id FROM lists WHERE term = 'and'")
def postings_intersect(spark, sf_dir):
    return postings.intersect_postings(materialize(postings.postings(load(spark, sf_dir, "documents"))), "the", "and")


@query("postings_antijoin", f"WITH {_POSTINGS} SELECT doc_id FROM lists WHERE term = 'the' EXCEPT SELECT doc_id FROM lists WHERE term = 'and'")
def postings_antijoin(spark, sf_dir):
    return postings.difference_postings(materialize(postings.postings(load(spark, sf_dir, "documents"))), "the", "and")


def _bitmap_sql(table: str, hit: str, key: str, name: str) -> str:
    return f"""SELECT '{name}' AS seq_id, row_number() OVER (ORDER BY bit) - 1 AS pos, bit - coalesce(lag(bit) OVER (ORDER BY bit), -1) AS value
FROM (SELECT {hit} AS hit, row_number() OVER (ORDER BY {key}) - 1 AS bit FROM {table}) WHERE hit"""


_ERROR = "event_type = 'error'"


@query(
    "bitmap_runs_ratio",
    f"WITH seqs AS ({_bitmap_sql('events', _ERROR, 'event_id', 'error')} UNION ALL {_bitmap_sql('labels', 'toxic = 1', 'doc_id', 'toxic')}) "
    + _report_sql((), (Codec("elias_gamma"), Codec("shared_gamma"), Codec("shared_gamma0"))),
)
def bitmap_runs_ratio(spark, sf_dir):
    a = bitmaps.bitmap_gaps(load(spark, sf_dir, "events"), F.col("event_type") == "error", "event_id", "error")
    b = bitmaps.bitmap_gaps(load(spark, sf_dir, "labels"), F.col("toxic") == 1, "doc_id", "toxic")
    return report(materialize(a.unionByName(b)), (Codec("elias_gamma"), Codec("shared_gamma"), Codec("shared_gamma0")))


# ---------------------------------------------------------------- types


@query("zigzag_acctbal", "SELECT c_custkey, CASE WHEN v < 0 THEN -2 * v - 1 ELSE 2 * v END AS coded, v AS back FROM (SELECT c_custkey, CAST(round(c_acctbal * 100) AS BIGINT) AS v FROM customer)")
def zigzag_acctbal(spark, sf_dir):
    rows = load(spark, sf_dir, "customer").select("c_custkey", B.zigzag(B.cents(F.col("c_acctbal"))).alias("coded"))
    return rows.withColumn("back", B.unzigzag(F.col("coded")))


@query(
    "timestamp_gaps",
    "SELECT pos, micros - coalesce(lag(micros) OVER (PARTITION BY pos // 4096 ORDER BY pos), micros) AS gap FROM (SELECT row_number() OVER (ORDER BY event_id) - 1 AS pos, epoch_us(ts) AS micros FROM events)",
)
def timestamp_gaps(spark, sf_dir):
    micros = F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', ts)")
    rows = with_chunks(with_position(load(spark, sf_dir, "events").select("event_id", micros.alias("micros")), ["event_id"]), 4096)
    before = F.lag("micros").over(Window.partitionBy("chunk_id").orderBy("pos"))
    return rows.select("pos", (F.col("micros") - F.coalesce(before, F.col("micros"))).alias("gap"))


@query("json_props_bits", r"""SELECT v AS value, count(*) AS n, CAST(length(bin(v)) AS INT) AS bits FROM (SELECT CAST(regexp_extract(props, '"k"\s*:\s*([0-9]+)', 1) AS BIGINT) AS v FROM events) GROUP BY v""")
def json_props(spark, sf_dir):
    rows = load(spark, sf_dir, "events").select(F.get_json_object("props", "$.k").cast("long").alias("value"))
    return rows.groupBy("value").agg(F.count(F.lit(1)).alias("n")).withColumn("bits", B.eff_bits(F.col("value")))


# ---------------------------------------------------------------- streams


_EVENT_BITS = "SELECT user_id, ts, 2 * length(bin(greatest(CAST(round(value * 100) AS BIGINT), 0) + 1)) - 1 AS bits FROM events"
_STREAM_CODEC = Codec("elias_gamma", transform="plus_one")


def _stream(kind: str):
    def run(spark, sf_dir):
        folder = _folder(spark, f"stream-{kind}")
        windows.run_to_batches(windows.window_cost(windows.read_events(spark, f"{sf_dir}/events.parque[t]"), _STREAM_CODEC, kind), folder)
        rows = spark.read.parquet(f"{folder}/out")
        return rows.withColumns({c: F.unix_micros(c) for c in ("start", "end")})

    return run


for _kind in ("tumbling", "sliding", "session"):
    QUERIES[f"stream_{_kind}_bits"] = _stream(_kind)
_DAY, _SIX = 86_400_000_000, 21_600_000_000
ORACLE_SQL["stream_tumbling_bits"] = f'SELECT t AS start, t + {_DAY} AS "end", count(*) AS n, CAST(sum(bits) AS BIGINT) AS bits FROM (SELECT epoch_us(ts) // {_DAY} * {_DAY} AS t, bits FROM ({_EVENT_BITS})) GROUP BY t'
ORACLE_SQL["stream_sliding_bits"] = (
    f'SELECT t AS start, t + {_DAY} AS "end", count(*) AS n, CAST(sum(bits) AS BIGINT) AS bits FROM (SELECT epoch_us(ts) // {_SIX} * {_SIX} - i * {_SIX} AS t, bits FROM ({_EVENT_BITS}), (SELECT unnest([0, 1, 2, 3]) AS i)) GROUP BY t'
)
ORACLE_SQL["stream_session_bits"] = f"""WITH e AS (SELECT user_id, epoch_us(ts) AS t, bits FROM ({_EVENT_BITS})),
s AS (SELECT *, sum(CASE WHEN t - before < 1800000000 THEN 0 ELSE 1 END) OVER (PARTITION BY user_id ORDER BY t ROWS UNBOUNDED PRECEDING) AS g
  FROM (SELECT *, coalesce(lag(t) OVER (PARTITION BY user_id ORDER BY t), t - 1800000000) AS before FROM e))
SELECT user_id, min(t) AS start, max(t) + 1800000000 AS "end", count(*) AS n, CAST(sum(bits) AS BIGINT) AS bits FROM s GROUP BY user_id, g"""


@query("stream_distinct_events", "SELECT count(*) AS n, count(DISTINCT event_id) AS ids FROM events")
def stream_distinct_events(spark, sf_dir):
    """The events read twice in one stream, with repeats dropped by the state."""
    folder = _folder(spark, "stream-distinct")
    events = windows.read_events(spark, f"{sf_dir}/events.parque[t]").select("event_id", "ts")
    windows.run_available(windows.distinct_events(events.union(events)), folder)
    return spark.read.parquet(f"{folder}/out").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("event_id").alias("ids"))


@query("stream_chunks_sum", "SELECT CAST(user_id % 8 AS VARCHAR) AS seq_id, count(*) AS n, CAST(sum(greatest(CAST(round(value * 100) AS BIGINT), 0)) AS BIGINT) AS total FROM events GROUP BY 1")
def stream_chunks_sum(spark, sf_dir):
    """Chunks built by a stateful processor from the stream, then summed; the timer flushes what is pending."""
    folder, key = _folder(spark, "stream-chunks"), "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key)
    spark.conf.set(key, windows.ROCKS)
    try:
        stream = windows.stream_encode(windows.read_events(spark, f"{sf_dir}/events.parque[t]"), Codec("shared_gamma"), 256, 8)
        windows.run_available(stream, folder)
    finally:
        spark.conf.set(key, before)
    return chunkstore.sum_encoded(spark.read.schema(chunkstore.CHUNK_SCHEMA).parquet(f"{folder}/out")).withColumn("total", F.col("total").cast("long"))


# ---------------------------------------------------------------- SQL functions and the data source


@query(
    "sql_functions",
    f"SELECT o_custkey, CAST({EFF} AS INT) AS b, CAST({EFF_BYTES} AS INT) AS bytes, CAST(2 * {EFF} - 1 AS BIGINT) AS elias, CAST(5 * {EFF} AS BIGINT) AS shared FROM (SELECT DISTINCT o_custkey, o_custkey AS value FROM orders)",
)
def sql_functions(spark, sf_dir):
    register_sql(spark)
    load(spark, sf_dir, "orders").createOrReplaceTempView("lanecodec_orders")
    return spark.sql(
        "SELECT DISTINCT o_custkey, eff_bits(o_custkey) AS b, eff_bytes(o_custkey) AS bytes, elias_gamma_bits(o_custkey) AS elias, shared_gamma_bits(o_custkey, 4) AS shared FROM lanecodec_orders"
    )


@query("udaf_encode", f"SELECT pos, value FROM ({seq_sql('custkey')})")
def udaf_encode(spark, sf_dir):
    register_sql(spark)
    with_chunks(sequence(spark, sf_dir, "custkey"), 1024).createOrReplaceTempView("lanecodec_values")
    return spark.sql(
        "SELECT c.first_pos + d.pos AS pos, d.value FROM (SELECT n.first_pos, n.n, p.payload FROM "
        "(SELECT chunk_id, min(pos) AS first_pos, CAST(count(*) AS INT) AS n FROM lanecodec_values GROUP BY chunk_id) n JOIN "
        "(SELECT chunk_id, encode_agg(pos, value) AS payload FROM lanecodec_values GROUP BY chunk_id) p ON n.chunk_id = p.chunk_id) c, LATERAL decode_chunk(c.payload, c.n, 'lane_byte_trim') d"
    )


@query("udf_encode", f"SELECT pos // 64 AS part, pos % 64 AS i, value FROM ({seq_sql('custkey')})")
def udf_encode(spark, sf_dir):
    register_sql(spark)
    block_arrays(sequence(spark, sf_dir, "custkey"), 64).createOrReplaceTempView("lanecodec_blocks")
    return spark.sql(
        "SELECT part, CAST(i AS BIGINT) AS i, value FROM (SELECT block_id AS part, posexplode(decode_block(encode_block(slice(values, 1, n), 'shared_gamma(k=4)'), n, 'shared_gamma(k=4)')) AS (i, value) FROM lanecodec_blocks)"
    )


@query("udtf_decode", f"SELECT pos, value FROM ({seq_sql('custkey')})")
def udtf_decode(spark, sf_dir):
    register_sql(spark)
    chunkstore.encode(sequence(spark, sf_dir, "custkey"), Codec("lane_byte_trim"), chunk_values=1024).createOrReplaceTempView("lanecodec_chunks")
    return spark.sql("SELECT c.first_pos + d.pos AS pos, d.value FROM lanecodec_chunks c, LATERAL decode_chunk(c.payload, c.n, 'lane_byte_trim') d")


@query("datasource_scan", f"SELECT seq_id, pos, value FROM ({all_sql(('custkey', 'total'))}) WHERE seq_id = 'custkey' AND value > 50")
def datasource_scan(spark, sf_dir):
    chunk_source.register(spark)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    folder = _folder(spark, "intchunks")
    chunks = chunkstore.encode(sequences(spark, sf_dir, ("custkey", "total")), Codec("shared_gamma"), chunk_values=1024)
    chunks.write.format("intchunks").mode("append").save(folder)
    return spark.read.format("intchunks").load(folder).where("seq_id = 'custkey' AND value > 50")
