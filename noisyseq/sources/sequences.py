"""Sequence databases from tables: sid, syms (codes from 1), ordered within each sequence.

Every builder comes with DuckDB SQL for the same database in long form
(sid, pos, sym), which the checks run.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

SCHEMA = "sid long, syms array<int>, len int"


@dataclass
class SequenceDb:
    """A database, its alphabet (sym, label) or size, and its long form in SQL."""

    frame: DataFrame
    m: int
    sql: str
    labels: Sequence[str] = ()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def coded(label: Column, labels: Sequence[str]) -> Column:
    """1, 2, ... for the listed labels; 0 for others, which no symbol is compatible with."""
    return F.array_position(F.array(*(F.lit(x) for x in labels)), label).cast("int")


def gathered(rows: DataFrame, sid: str, order: Sequence[str], sym: Column) -> DataFrame:
    """One array a sequence, in order; pre-aggregated where the input is, then sorted row by row."""
    own = rows.select(F.col(sid).cast("long").alias("sid"), F.struct(*order, sym.alias("sym")).alias("x"))
    arrays = own.groupBy("sid").agg(F.sort_array(F.collect_list("x")).alias("xs"))
    syms = F.transform("xs", lambda x: x["sym"])
    return arrays.select("sid", syms.alias("syms"), F.size("xs").alias("len"))


EVENT_TYPES = ("click", "error", "purchase", "signup", "view")
BRANDS = tuple(f"Brand#{a}{b}" for a in range(1, 6) for b in range(1, 6))
PRIORITIES = ("1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW")
LETTERS = tuple("abcdefghijklmnopqrstuvwxyz")


def distinct_labels(rows: DataFrame, column: str, most: int = 1_000_000) -> list[str]:
    """Sorted labels of a column, an alphabet: a list that the driver can hold."""
    found = [r[0] for r in rows.select(column).where(F.col(column).isNotNull()).distinct().orderBy(column).limit(most + 1).collect()]
    if len(found) > most:
        raise ValueError(f"{column} has more than {most} labels")
    return found


def quoted(labels: Sequence[str]) -> str:
    return "[" + ", ".join("'" + x.replace("'", "''") + "'" for x in labels) + "]"


def long_sql(source: str, sid: str, order: Sequence[str], sym: str) -> str:
    return f"SELECT CAST({sid} AS BIGINT) AS sid, row_number() OVER (PARTITION BY {sid} ORDER BY {', '.join(order)}, {sym}) AS pos, {sym} AS sym FROM {source}"


def seq_events(spark: SparkSession, sf_dir: str) -> SequenceDb:
    """Each user's events in time."""
    rows = table(spark, sf_dir, "events")
    sql = long_sql("events", "user_id", ["ts", "event_id"], f"CAST(coalesce(list_position({quoted(EVENT_TYPES)}, event_type), 0) AS INT)")
    return SequenceDb(gathered(rows, "user_id", ["ts", "event_id"], coded(F.col("event_type"), EVENT_TYPES)), 5, sql, EVENT_TYPES)


def bins(value: Column, n: int) -> Column:
    """Logarithmic bins of positive values, doubling, from 1 to n."""
    return F.least(F.lit(n), F.greatest(F.lit(1), F.floor(F.log2(F.greatest(value, F.lit(1.0)))).cast("int") + 1)).cast("int")


def seq_event_bins(spark: SparkSession, sf_dir: str, n: int = 8) -> SequenceDb:
    """Each user's quantised values."""
    rows = table(spark, sf_dir, "events")
    sql = long_sql("events", "user_id", ["ts", "event_id"], f"CAST(least({n}, greatest(1, CAST(floor(log2(greatest(value, 1.0))) AS INT) + 1)) AS INT)")
    return SequenceDb(gathered(rows, "user_id", ["ts", "event_id"], bins(F.col("value"), n)), n, sql)


LINE_ORDER = ("o_orderdate", "o_orderkey", "l_linenumber", "l_partkey", "l_suppkey")
CUSTOMER_LINES = "(SELECT * FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN part ON l_partkey = p_partkey)"


def customer_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order lines with their customer and part; the optimiser broadcasts what its size check lets it."""
    orders, lines, part = (table(spark, sf_dir, t) for t in ("orders", "lineitem", "part"))
    return (
        orders.select("o_orderkey", "o_custkey", "o_orderdate")
        .join(lines.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"), F.col("o_orderkey") == F.col("l_orderkey"))
        .join(part.select("p_partkey", "p_brand", "p_type"), F.col("l_partkey") == F.col("p_partkey"))
    )


def seq_customer_brands(spark: SparkSession, sf_dir: str) -> SequenceDb:
    """The brands that each customer bought."""
    sym = f"CAST(coalesce(list_position({quoted(BRANDS)}, p_brand), 0) AS INT)"
    return SequenceDb(gathered(customer_lines(spark, sf_dir), "o_custkey", LINE_ORDER, coded(F.col("p_brand"), BRANDS)), 25, long_sql(CUSTOMER_LINES, "o_custkey", LINE_ORDER, sym), BRANDS)


def seq_customer_types(spark: SparkSession, sf_dir: str) -> SequenceDb:
    labels = distinct_labels(table(spark, sf_dir, "part"), "p_type")
    sym = f"CAST(coalesce(list_position({quoted(labels)}, p_type), 0) AS INT)"
    return SequenceDb(gathered(customer_lines(spark, sf_dir), "o_custkey", LINE_ORDER, coded(F.col("p_type"), labels)), len(labels), long_sql(CUSTOMER_LINES, "o_custkey", LINE_ORDER, sym), labels)


def seq_customer_parts(spark: SparkSession, sf_dir: str, m: int = 200) -> SequenceDb:
    """Part keys in m buckets: for sweeps of the alphabet's size."""
    sym = f"CAST(l_partkey % {m} + 1 AS INT)"
    return SequenceDb(gathered(customer_lines(spark, sf_dir), "o_custkey", LINE_ORDER, (F.col("l_partkey") % m + 1).cast("int")), m, long_sql(CUSTOMER_LINES, "o_custkey", LINE_ORDER, sym))


def seq_customer_priority(spark: SparkSession, sf_dir: str) -> SequenceDb:
    rows = table(spark, sf_dir, "orders")
    sym = f"CAST(coalesce(list_position({quoted(PRIORITIES)}, o_orderpriority), 0) AS INT)"
    order = ["o_orderdate", "o_orderkey"]
    return SequenceDb(gathered(rows, "o_custkey", order, coded(F.col("o_orderpriority"), PRIORITIES)), 5, long_sql("orders", "o_custkey", order, sym), PRIORITIES)


def seq_order_brands(spark: SparkSession, sf_dir: str) -> SequenceDb:
    sym = f"CAST(coalesce(list_position({quoted(BRANDS)}, p_brand), 0) AS INT)"
    order = ["l_linenumber", "l_partkey", "l_suppkey"]
    source = "(SELECT * FROM lineitem JOIN part ON l_partkey = p_partkey)"
    rows = table(spark, sf_dir, "lineitem").select("l_orderkey", *order).join(table(spark, sf_dir, "part").select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
    return SequenceDb(gathered(rows, "l_orderkey", order, coded(F.col("p_brand"), BRANDS)), 25, long_sql(source, "l_orderkey", order, sym), BRANDS)


def seq_order_regions(spark: SparkSession, sf_dir: str) -> SequenceDb:
    """The regions that each order's lines are supplied from: short sequences of five symbols."""
    order = ["l_linenumber", "l_partkey", "l_suppkey"]
    suppliers = table(spark, sf_dir, "supplier").join(F.broadcast(table(spark, sf_dir, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "n_regionkey")  # 25 nations
    rows = table(spark, sf_dir, "lineitem").select("l_orderkey", *order).join(suppliers, F.col("l_suppkey") == F.col("s_suppkey"))
    source = "(SELECT * FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey)"
    sym = "CAST(n_regionkey + 1 AS INT)"
    return SequenceDb(gathered(rows, "l_orderkey", order, (F.col("n_regionkey") + 1).cast("int")), 5, long_sql(source, "l_orderkey", order, sym))


FLAGS = tuple(a + b for a in "ANR" for b in "FO")


def seq_supplier_flags(spark: SparkSession, sf_dir: str) -> SequenceDb:
    """Long sequences over few symbols."""
    sym = f"CAST(coalesce(list_position({quoted(FLAGS)}, l_returnflag || l_linestatus), 0) AS INT)"
    order = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey"]
    rows = table(spark, sf_dir, "lineitem")
    return SequenceDb(gathered(rows, "l_suppkey", order, coded(F.concat("l_returnflag", "l_linestatus"), FLAGS)), 6, long_sql("lineitem", "l_suppkey", order, sym), FLAGS)


def seq_conversation_roles(spark: SparkSession, sf_dir: str) -> SequenceDb:
    rows = table(spark, sf_dir, "conversations")
    labels = distinct_labels(rows, "role")
    sym = f"CAST(coalesce(list_position({quoted(labels)}, role), 0) AS INT)"
    return SequenceDb(gathered(rows, "conv_id", ["turn"], coded(F.col("role"), labels)), len(labels), long_sql("conversations", "conv_id", ["turn"], sym), labels)


def split_long(source: str, sid: str, array: str) -> str:
    return f"SELECT {sid} AS sid, unnest(range(1, len(x) + 1)) AS pos, unnest(x) AS sym FROM (SELECT {sid}, {array} AS x FROM {source})"


def seq_page_tags(spark: SparkSession, sf_dir: str) -> SequenceDb:
    """Opening tags of each page in order."""
    pattern = r"<([a-zA-Z][a-zA-Z0-9]*)"
    rows = table(spark, sf_dir, "pages").select(F.col("page_id").cast("long").alias("sid"), F.transform(F.expr(f"regexp_extract_all(coalesce(html, ''), '{pattern}', 1)"), F.lower).alias("tags"))
    labels = distinct_labels(rows.select(F.explode("tags").alias("tag")), "tag")
    syms = F.transform("tags", lambda t: coded(t, labels))
    array = f"list_transform(regexp_extract_all(coalesce(html, ''), '{pattern}', 1), lambda t: CAST(list_position({quoted(labels)}, lower(t)) AS INT))"
    return SequenceDb(rows.select("sid", syms.alias("syms"), F.size("tags").alias("len")), len(labels), split_long("pages", "page_id", array), labels)


#: Lines of one document are numbered from its id times this.
LINES = 1 << 31


def seq_doc_lines(spark: SparkSession, sf_dir: str) -> SequenceDb:
    """All letters a-z of each lower-cased line that has any."""
    docs = table(spark, sf_dir, "documents")
    lines = docs.select("doc_id", F.posexplode(F.split(F.coalesce("text", F.lit("")), "\n")).alias("line_no", "line"))
    letters = F.regexp_replace(F.lower("line"), "[^a-z]", "")
    kept = lines.select((F.col("doc_id") * LINES + F.col("line_no")).cast("long").alias("sid"), letters.alias("own")).where("own <> ''")
    frame = kept.select("sid", "own").mapInArrow(letter_codes, "sid long, syms array<int>")
    return SequenceDb(frame.withColumn("len", F.size("syms")), 26, lines_sql(), LETTERS)


def letter_codes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Codes from 1 of texts that are all letters a-z: their bytes, as Arrow holds them, less 96."""
    for batch in batches:
        own = batch.column(1).cast(pa.large_binary())
        edges = np.frombuffer(own.buffers()[1], np.int64)[own.offset : own.offset + len(own) + 1]
        codes = np.frombuffer(own.buffers()[2], np.uint8)[edges[0] : edges[-1]].astype(np.int32) - 96
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array((edges - edges[0]).astype(np.int32)), pa.array(codes))], names=["sid", "syms"])


def letters_sql() -> str:
    lines = "SELECT doc_id, generate_subscripts(x, 1) AS line_no, unnest(x) AS line FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS x FROM documents)"
    letters = f"SELECT doc_id * {LINES} + line_no - 1 AS sid, regexp_replace(lower(line), '[^a-z]', '', 'g') AS own FROM ({lines})"
    return f"SELECT * FROM ({letters}) WHERE own <> ''"


def lines_sql() -> str:
    return split_long(f"({letters_sql()})", "sid", "list_transform(string_split(own, ''), lambda c: CAST(ascii(c) - 96 AS INT))")


def seq_embedding_bins(spark: SparkSession, sf_dir: str, n: int = 4) -> SequenceDb:
    """Vector components in n bins an eighth wide around 0."""
    rows = table(spark, sf_dir, "embeddings")
    half = n // 2
    bin_of = lambda x: F.least(F.lit(n), F.greatest(F.lit(1), (F.floor(x.cast("double") * 8) + half + 1).cast("int"))).cast("int")
    frame = rows.select(F.col("vec_id").cast("long").alias("sid"), F.transform("embedding", bin_of).alias("syms"), F.size("embedding").alias("len"))
    array = f"list_transform(embedding, lambda x: CAST(least({n}, greatest(1, CAST(floor(CAST(x AS DOUBLE) * 8) AS INT) + {half + 1})) AS INT))"
    return SequenceDb(frame, n, split_long("embeddings", "vec_id", array))


def seq_doc_words(spark: SparkSession, sf_dir: str, m: int = 1000) -> SequenceDb:
    """Words of documents: the m - 1 commonest have codes, all others share the last."""
    words = table(spark, sf_dir, "documents").select("doc_id", F.filter(F.split(F.lower(F.coalesce("text", F.lit(""))), r"[^\p{L}\p{N}]+"), lambda w: w != "").alias("words"))
    counts = words.select(F.explode("words").alias("word")).groupBy("word").agg(F.count("*").alias("n"))
    top = counts.orderBy(F.desc("n"), "word").limit(m - 1)
    codes = top.select("word", F.row_number().over(Window.orderBy(F.desc("n"), "word")).alias("code"))  # m - 1 rows
    placed = words.select("doc_id", F.posexplode("words").alias("at", "word")).join(F.broadcast(codes), "word", "left")
    return SequenceDb(gathered(placed, "doc_id", ["at"], F.coalesce("code", F.lit(m)).cast("int")), m, "")


def read_sequences(spark: SparkSession, path: str, fmt: str = "parquet", separator: str = " ") -> DataFrame:
    """Sequences from files: parquet, orc and json with sid and syms; csv with sid and a separated list; fasta with a header line before each sequence of letters."""
    if fmt in ("parquet", "orc"):
        return getattr(spark.read, fmt)(path).select("sid", "syms", F.size("syms").alias("len"))
    if fmt == "json":
        return spark.read.schema("sid long, syms array<int>").json(path).select("sid", "syms", F.size("syms").alias("len"))
    if fmt == "csv":
        rows = spark.read.schema("sid long, list string").csv(path, header=True)
        syms = F.transform(F.split("list", separator), lambda x: x.cast("int"))
        return rows.select("sid", syms.alias("syms")).withColumn("len", F.size("syms"))
    if fmt == "fasta":
        rows = spark.read.text(path, lineSep=">").where(F.trim("value") != "")
        parts = F.split("value", "\n")
        letters = F.lower(F.regexp_replace(F.array_join(F.slice(parts, 2, 1_000_000_000), ""), "[^A-Za-z]", ""))
        syms = F.filter(F.transform(F.split(letters, ""), lambda c: (F.ascii(c) - 96).cast("int")), lambda x: x > 0)
        return rows.select(F.xxhash64("value").alias("sid"), syms.alias("syms")).withColumn("len", F.size("syms"))
    raise ValueError(f"no format {fmt}")


def write_sequences(db: DataFrame, path: str, fmt: str = "parquet") -> None:
    if fmt == "csv":
        db.select("sid", F.array_join(F.transform("syms", lambda x: x.cast("string")), " ").alias("list")).write.csv(path, header=True)
    else:
        getattr(db.select("sid", "syms").write, fmt)(path)

