"""Every query of the engine by name, with DuckDB SQL for those that SQL can express.

Totals are exact integers: compatibilities in hundredths or thousandths, multiplied and
summed as integers, so both engines give the same values to the last bit.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass
from itertools import combinations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from noisyseq.functions import bounds, compat, lattice
from noisyseq.functions import expressions as E
from noisyseq.functions.lattice import Pattern
from noisyseq.operators import border, match, phase1, phase2, sampling
from noisyseq.plans import metrics, mine, workloads
from noisyseq.plans import relational as R
from noisyseq.sources import fixtures, noise
from noisyseq.sources import sequences as S
from noisyseq.sources.storage import stored
from noisyseq.streaming import tracker

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, Callable[[], str]] = {}


def query(name: str, oracle: Callable[[], str] | None = None):
    def keep(f: Query) -> Query:
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return keep


@dataclass
class Noise:
    """A uniform matrix in units: ``stay`` on the diagonal, ``other`` elsewhere, of ``scale``."""

    m: int
    stay: int
    other: int
    scale: int = 1000

    def units(self) -> dict[tuple[int, int], int]:
        return {(t, o): self.stay if t == o else self.other for t in range(1, self.m + 1) for o in range(1, self.m + 1) if t == o or self.other}

    def shares(self) -> dict[tuple[int, int], float]:
        return {k: u / self.scale for k, u in self.units().items()}

    def sql(self) -> str:
        return R.uniform_matrix(self.m, self.stay, self.other)


class Printed(Noise):
    """The worked five-symbol matrix, in hundredths."""

    def __init__(self):
        super().__init__(5, 0, 0, 100)

    def units(self) -> dict[tuple[int, int], int]:
        return fixtures.units()

    def sql(self) -> str:
        return R.values_matrix(fixtures.units())


def identity(m: int) -> Noise:
    return Noise(m, 1, 0, 1)


class LongSql:
    """Long-form SQL of the databases whose alphabet is known without reading a table."""

    events = staticmethod(lambda: S.long_sql("events", "user_id", ["ts", "event_id"], f"CAST(coalesce(list_position({S.quoted(S.EVENT_TYPES)}, event_type), 0) AS INT)"))


ORDER_SUPPLIERS = "(SELECT * FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey)"


def order_regions_long() -> str:
    return S.long_sql(ORDER_SUPPLIERS, "l_orderkey", ["l_linenumber", "l_partkey", "l_suppkey"], "CAST(n_regionkey + 1 AS INT)")


# Labels of the given tables whose distinct values are few.
TYPES = ("ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD")
ROLES = ("assistant", "system", "user")


def fixture_long() -> str:
    rows = ", ".join(f"({i}, {j}, {x})" for i, s in enumerate(fixtures.SEQUENCES, 1) for j, x in enumerate(s, 1))
    return f"SELECT CAST(sid AS BIGINT) AS sid, pos, sym FROM (VALUES {rows}) AS t(sid, pos, sym)"


def fixture_db(spark: SparkSession, sf_dir: str) -> S.SequenceDb:
    return S.SequenceDb(fixtures.sequences(spark), 5, fixture_long())


BRAND_SYM = f"CAST(coalesce(list_position({S.quoted(S.BRANDS)}, p_brand), 0) AS INT)"
DATABASES: dict[str, tuple[Callable, Callable[[], str], Noise]] = {
    "fig4": (fixture_db, fixture_long, Printed()),
    "events": (S.seq_events, LongSql.events, Printed()),
    "event_bins": (
        S.seq_event_bins,
        lambda: S.long_sql("events", "user_id", ["ts", "event_id"], "CAST(least(8, greatest(1, CAST(floor(log2(greatest(value, 1.0))) AS INT) + 1)) AS INT)"),
        Noise(8, 860, 20),
    ),
    "brands": (S.seq_customer_brands, lambda: S.long_sql(S.CUSTOMER_LINES, "o_custkey", S.LINE_ORDER, BRAND_SYM), Noise(25, 880, 5)),
    "order_brands": (S.seq_order_brands, lambda: S.long_sql("(SELECT * FROM lineitem JOIN part ON l_partkey = p_partkey)", "l_orderkey", ["l_linenumber", "l_partkey", "l_suppkey"], BRAND_SYM), Noise(25, 880, 5)),
    "priority": (S.seq_customer_priority, lambda: S.long_sql("orders", "o_custkey", ["o_orderdate", "o_orderkey"], f"CAST(coalesce(list_position({S.quoted(S.PRIORITIES)}, o_orderpriority), 0) AS INT)"), Noise(5, 800, 50)),
    "flags": (S.seq_supplier_flags, lambda: S.long_sql("lineitem", "l_suppkey", ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey"], f"CAST(coalesce(list_position({S.quoted(S.FLAGS)}, l_returnflag || l_linestatus), 0) AS INT)"), Noise(6, 800, 40)),
    "lines": (S.seq_doc_lines, S.lines_sql, Noise(26, 900, 4)),
    "embeddings": (S.seq_embedding_bins, lambda: S.split_long("embeddings", "vec_id", "list_transform(embedding, lambda x: CAST(least(4, greatest(1, CAST(floor(CAST(x AS DOUBLE) * 8) AS INT) + 3)) AS INT))"), Noise(4, 850, 50)),
}


def build(name: str, spark: SparkSession, sf_dir: str) -> S.SequenceDb:
    return DATABASES[name][0](spark, sf_dir)


def tables(name: str, own: Noise | None = None) -> list[str]:
    return [R.base(DATABASES[name][1](), (own or DATABASES[name][2]).sql())]


def every_pattern(m: int, k: int, max_gap: int = 0) -> set[Pattern]:
    level = {(s,) for s in range(1, m + 1)}
    for _ in range(k - 1):
        level = {p + (0,) * gap + (s,) for p in level for s in range(1, m + 1) for gap in range(max_gap + 1)}
    return level


def exact_totals(db: S.SequenceDb, patterns: set[Pattern], own: Noise) -> DataFrame:
    """pid, k, total: exact totals in units of patterns that have any."""
    rows = match.totals(db.frame, patterns, own.units(), exact=True).where("total > 0")
    k = F.size(F.filter(F.split("pid", r"\."), lambda x: x != "0"))
    return rows.select("pid", k.cast("int").alias("k"), "total")


def level_query(db: str, k: int, own: Noise | None = None, max_gap: int = 0, only_gapped: bool = False, given: tuple[Callable, Callable[[], str]] | None = None) -> None:
    """``given``: a builder and its SQL instead of the database's own, with the database's matrix."""
    used = own or DATABASES[db][2]
    name = f"{'support' if used.scale == 1 else 'match'}_{db}_k{k}" + (f"_gap{max_gap}" if max_gap else "")

    make, long = given or DATABASES[db][:2]

    @query(name, lambda: R.with_tables([R.base(long(), used.sql())], f"SELECT pid, k, total FROM ({R.patterns(k, max_gap)})"))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        source = make(spark, sf_dir)
        return exact_totals(source, every_pattern(source.m, k, max_gap), used)


for _db, _k, _own, _gap in (
    ("fig4", 2, identity(5), 0),
    ("events", 2, None, 0),
    ("events", 2, identity(5), 0),
    ("events", 3, None, 0),
    ("events", 2, None, 3),
    ("event_bins", 2, None, 0),
    ("brands", 2, None, 0),
    ("brands", 2, identity(25), 0),
    ("priority", 2, None, 0),
    ("priority", 3, identity(5), 0),
    ("flags", 2, None, 0),
    ("lines", 2, identity(26), 0),
    ("embeddings", 2, None, 0),
    ("order_brands", 2, identity(25), 0),
):
    level_query(_db, _k, _own, _gap)

# the worked matrix on a given table
for _k in (1, 2, 4):
    level_query("fig4", _k, given=(S.seq_order_regions, order_regions_long))


def profile_query(db: str) -> None:
    sql = "SELECT CAST(count(*) AS BIGINT) AS n, min(len) AS shortest, max(len) AS longest, CAST(sum(len) AS BIGINT) AS symbols, CAST((SELECT count(DISTINCT sym) FROM s) AS BIGINT) AS m FROM (SELECT sid, CAST(count(*) AS INT) AS len FROM s GROUP BY sid)"

    @query(f"seq_{db}_profile", lambda: R.with_tables(tables(db), sql))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        own = build(db, spark, sf_dir).frame.where("len > 0")
        kinds = own.select(F.explode(F.array_distinct("syms")).alias("x")).agg(F.count_distinct("x").alias("m"))
        sizes = own.agg(F.count("*").alias("n"), F.min("len").cast("int").alias("shortest"), F.max("len").cast("int").alias("longest"), F.sum(F.col("len").cast("long")).alias("symbols"))
        return sizes.crossJoin(kinds)  # one row by one row


def symbol_query(db: str, distinct: bool = True) -> None:
    sql = "SELECT truth AS sym, CAST(sum(best) AS BIGINT) AS total, CAST(max(best) AS INT) AS top FROM (SELECT sid, truth, max(u) AS best FROM p GROUP BY sid, truth) GROUP BY truth"

    @query(f"symbol_match_{db}" + ("" if distinct else "_each_occurrence"), lambda: R.with_tables(tables(db), sql))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        own = DATABASES[db][2]
        matrix = spark.createDataFrame([(t, o, u) for (t, o), u in own.units().items()], "truth int, observed int, p int")
        best = phase1.per_sequence(build(db, spark, sf_dir).frame, matrix, distinct)
        return best.groupBy(F.col("truth").alias("sym")).agg(F.sum(F.col("best").cast("long")).alias("total"), F.max("best").alias("top"))


for _db in DATABASES:
    profile_query(_db)
    symbol_query(_db)
symbol_query("events", False)
symbol_query("brands", False)


def frequent_query(db: str, max_k: int, threshold: float, run: Callable, name: str, own: Noise | None = None, max_gap: int = 0, maximal: bool = False) -> None:
    used = own or DATABASES[db][2]

    def oracle() -> str:
        found = R.frequent(max_k, used.scale, threshold, max_gap)
        if not maximal:
            return R.with_tables(tables(db, used), f"SELECT pid, k, total FROM ({found})")
        above = "SELECT 1 FROM f g WHERE g.k = f.k + 1 AND contains('.' || g.pid || '.', '.' || f.pid || '.')"
        return R.with_tables([*tables(db, used), f"f AS ({found})"], f"SELECT pid, k, total FROM f WHERE NOT EXISTS ({above})")

    @query(name, oracle)
    def go(spark: SparkSession, sf_dir: str) -> DataFrame:
        source = build(db, spark, sf_dir)
        found = run(source, used.shares() if used.scale > 1 else used.units(), threshold, max_k, max_gap)
        own_rows = found.border if maximal else found.frequent
        n = found.ledger.rows
        rows = [(lattice.pid(p), lattice.size(p), round(found.match[p] * n * used.scale ** lattice.size(p))) for p in sorted(own_rows)]
        return spark.createDataFrame(rows, "pid string, k int, total long")


def by_levels(db, entries, t, max_k, max_gap):
    return mine.levelwise(db.frame, entries, t, max_k=max_k, max_gap=max_gap)


def by_lookahead(db, entries, t, max_k, max_gap):
    found = mine.lookahead(db.frame, entries, t, max_k=max_k, max_gap=max_gap)
    data = mine.database(db.frame, entries)
    unknown = [p for p, x in found.match.items() if x is None]
    found.match |= data.count(unknown, "report") if unknown else {}
    return found


def exact_phases(db, entries, t, max_k, max_gap, **options):
    """A sample as large as the database: what the bound leaves open is settled exactly, and what it calls frequent is counted."""
    found = mine.three_phase(db.frame, entries, t, n=10**9, max_k=max_k, max_gap=max_gap, spread="unit", verify=True, **options)
    return with_symbols(found, db, entries)


def with_symbols(found, db, entries):
    missing = [p for p, x in found.match.items() if x is None]
    if missing:
        found.match |= mine.database(db.frame, entries).count(missing, "report")
    return found


def sampled(db, entries, t, max_k, max_gap):
    return with_symbols(mine.sampled_levelwise(db.frame, entries, t, n=10**9, max_k=max_k, max_gap=max_gap, spread="unit", verify=True), db, entries)


frequent_query("events", 3, 0.3, by_levels, "frequent_levelwise_events")
frequent_query("events", 3, 0.3, by_levels, "frequent_border_events", maximal=True)
frequent_query("events", 2, 0.45, by_levels, "frequent_levelwise_events_gap1", max_gap=1)
frequent_query("brands", 2, 0.03, by_levels, "frequent_levelwise_brands")
frequent_query("brands", 2, 0.06, by_levels, "support_levelwise_brands", identity(25))
frequent_query("events", 3, 0.3, by_lookahead, "lookahead_frequent_events")
frequent_query("events", 3, 0.3, exact_phases, "three_phase_frequent_events")
frequent_query("events", 3, 0.3, lambda *a: exact_phases(*a, order="greedy", budget=7), "three_phase_greedy_events")
frequent_query("events", 3, 0.3, lambda *a: exact_phases(*a, store="implicit"), "three_phase_implicit_events")
frequent_query("events", 3, 0.3, lambda *a: exact_phases(*a, max_layers=1), "three_phase_halfway_events")
frequent_query("events", 3, 0.3, lambda *a: exact_phases(*a, search="dfs"), "three_phase_depth_first_events")
frequent_query("events", 3, 0.3, lambda *a: exact_phases(*a, search="lookahead"), "three_phase_look_ahead_search_events")
frequent_query("events", 3, 0.3, lambda *a: exact_phases(*a, bound="bernstein"), "three_phase_bernstein_events")
frequent_query("events", 3, 0.3, sampled, "sampled_levelwise_frequent_events")
frequent_query("priority", 3, 0.21, by_levels, "frequent_levelwise_priority")


def support_by_windows(max_k: int, threshold: float) -> str:
    """Frequent letter runs of lines: each line's distinct windows, counted."""
    pid = "array_to_string(list_transform(string_split(w, ''), lambda c: CAST(ascii(c) - 96 AS VARCHAR)), '.')"
    windows = " UNION ALL ".join(f"SELECT DISTINCT sid, {k} AS k, substr(own, unnest(range(1, length(own) - {k - 2})), {k}) AS w FROM l" for k in range(1, max_k + 1))
    kept = f"SELECT w, k, count(*) AS total FROM ({windows}) GROUP BY w, k HAVING count(*) >= {threshold} * (SELECT count(*) FROM l)"
    return f"WITH l AS ({S.letters_sql()}) SELECT {pid} AS pid, CAST(k AS INT) AS k, CAST(total AS BIGINT) AS total FROM ({kept})"


# the oracle looks further than the last level that has patterns on the given tables, which is the 7th
@query("support_levelwise_lines", lambda: support_by_windows(12, 0.051))
def support_levelwise_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Level after level until one is empty, however deep the oracle looks."""
    found = mine.levelwise(build("lines", spark, sf_dir).frame, match.identity_entries(26), 0.051, max_k=10**9, max_span=10**9)
    rows = [(lattice.pid(p), lattice.size(p), round(x * found.ledger.rows)) for p, x in sorted(found.match.items())]
    return spark.createDataFrame(rows, "pid string, k int, total long")


CANDIDATES_SQL = "SELECT a.pid || '.' || b.pid AS pid FROM f a, f b WHERE a.k = 1 AND b.k = 1"


@query("candidates_pairs_brands", lambda: R.with_tables([*tables("brands"), f"f AS ({R.frequent(1, 1000, 0.5)})"], CANDIDATES_SQL))
def candidates_pairs_brands(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = DATABASES["brands"][2]
    found = mine.levelwise(build("brands", spark, sf_dir).frame, own.shares(), 0.5, max_k=1).frequent
    return lattice.frame(spark, lattice.candidates(found)).select("pid")


TRIPLES_SQL = "SELECT a.pid || '.' || split_part(b.pid, '.', 2) AS pid FROM f a JOIN f b ON split_part(a.pid, '.', 2) = split_part(b.pid, '.', 1) WHERE a.k = 2 AND b.k = 2"


@query("candidates_triples_events", lambda: R.with_tables([*tables("events"), f"f AS ({R.frequent(2, 100, 0.6)})"], TRIPLES_SQL))
def candidates_triples_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = mine.levelwise(build("events", spark, sf_dir).frame, fixtures.entries(), 0.6, max_k=2).frequent
    return lattice.frame(spark, lattice.candidates({p for p in found if lattice.size(p) == 2})).select("pid")


@query("segment_redistribution", lambda: f"WITH c AS ({R.values_matrix(fixtures.units())}) SELECT a.truth || '.' || b.truth AS pid, CAST(a.u * b.u AS BIGINT) AS share FROM c a, c b WHERE a.observed = 2 AND b.observed = 2")
def segment_redistribution(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = match.redistribute((2, 2), fixtures.matrix(spark))
    return rows.select("pid", F.round(F.col("share") * 10_000).cast("long").alias("share"))


TRACE_SQL = "SELECT sid, pos, sym, max(coalesce(u, 0)) OVER (PARTITION BY sid, sym ORDER BY pos) AS best FROM (SELECT s.sid, s.pos, t.sym, c.u FROM s CROSS JOIN (SELECT DISTINCT truth AS sym FROM c) t LEFT JOIN c ON c.truth = t.sym AND c.observed = s.sym)"


@query("phase1_trace", lambda: R.with_tables(tables("fig4"), TRACE_SQL))
def phase1_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = phase1.trace(fixtures.sequences(spark), fixtures.matrix(spark))
    return rows.select("sid", "pos", "sym", F.round(F.col("best") * 100).cast("int").alias("best"))


CUMULATIVE_SQL = "SELECT sid, sym, CAST(sum(coalesce(best, 0)) OVER (PARTITION BY sym ORDER BY sid) AS BIGINT) AS total FROM (SELECT DISTINCT sid FROM s) CROSS JOIN (SELECT DISTINCT truth AS sym FROM c) LEFT JOIN (SELECT sid AS own, truth, max(u) AS best FROM p GROUP BY sid, truth) ON own = sid AND truth = sym"


@query("phase1_cumulative", lambda: R.with_tables(tables("fig4"), CUMULATIVE_SQL))
def phase1_cumulative(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = phase1.cumulative(fixtures.sequences(spark), fixtures.matrix(spark))
    return rows.select("sid", "sym", F.round(F.col("total") * 400).cast("long").alias("total"))


ALIGN_SQL = "SELECT sid, v AS value, start FROM (SELECT a.sid, CAST(a.pos AS INT) AS start, a.u * b.u AS v, row_number() OVER (PARTITION BY a.sid ORDER BY a.u * b.u DESC, a.pos) AS nth FROM p a JOIN p b ON a.sid = b.sid AND b.pos = a.pos + 1 WHERE a.truth = 1 AND b.truth = 2) WHERE nth = 1"


@query("best_alignment_events", lambda: R.with_tables(tables("events"), ALIGN_SQL))
def best_alignment_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    best = match.best_alignments(build("events", spark, sf_dir).frame, [(1, 2)], fixtures.matrix(spark)).where("value > 0")
    return best.select("sid", F.round(F.col("value") * 10_000).cast("int").alias("value"), "start")


MINUS_SQL = "SELECT a.pid, CAST(a.total - coalesce(b.total, 0) * 10000 AS BIGINT) AS correction FROM ({a}) a LEFT JOIN ({b}) b ON a.pid = b.pid"


@query(
    "match_minus_support_events",
    lambda: R.with_tables([*tables("events"), "q AS (SELECT sid, pos, sym AS truth, 1 AS u FROM s)"], MINUS_SQL.format(a=R.patterns(2), b=R.patterns(2, placed="q"))),
)
def match_minus_support_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = match.compare(build("events", spark, sf_dir).frame, every_pattern(5, 2), fixtures.matrix(spark), 5)
    n = build("events", spark, sf_dir).frame.count()
    return rows.select("pid", F.round(F.col("correction") * n * 10_000).cast("long").alias("correction"))


def grouped_symbols(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Best value of each brand for each customer, with the customer's nation, region and market segment."""
    own = DATABASES["brands"][2]
    matrix = spark.createDataFrame([(t, o, u) for (t, o), u in own.units().items()], "truth int, observed int, p int")
    best = phase1.per_sequence(build("brands", spark, sf_dir).frame, matrix)
    people = S.table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("sid"), "c_mktsegment", "c_nationkey")
    places = S.table(spark, sf_dir, "nation").join(S.table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("n_nationkey").alias("c_nationkey"), "n_name", "r_name")
    return best.join(people, "sid").join(F.broadcast(places), "c_nationkey")  # 25 nations


GROUPED = "g AS (SELECT b.truth AS sym, b.best, c_mktsegment, n_name, r_name FROM (SELECT sid, truth, max(u) AS best FROM p GROUP BY sid, truth) b JOIN customer ON c_custkey = sid JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"


@query("match_by_region_rollup", lambda: R.with_tables([*tables("brands"), GROUPED], "SELECT r_name, n_name, CAST(sum(best) AS BIGINT) AS total FROM g GROUP BY ROLLUP (r_name, n_name)"))
def match_by_region_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return grouped_symbols(spark, sf_dir).rollup("r_name", "n_name").agg(F.sum(F.col("best").cast("long")).alias("total"))


@query("match_by_segment_cube", lambda: R.with_tables([*tables("brands"), GROUPED], "SELECT c_mktsegment, r_name, CAST(sum(best) AS BIGINT) AS total FROM g GROUP BY CUBE (c_mktsegment, r_name)"))
def match_by_segment_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return grouped_symbols(spark, sf_dir).cube("c_mktsegment", "r_name").agg(F.sum(F.col("best").cast("long")).alias("total"))


@query("match_by_nation_grouping_sets", lambda: R.with_tables([*tables("brands"), GROUPED], "SELECT sym, n_name, c_mktsegment, CAST(sum(best) AS BIGINT) AS total FROM g GROUP BY GROUPING SETS ((sym, n_name), (sym, c_mktsegment), (sym))"))
def match_by_nation_grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = grouped_symbols(spark, sf_dir).withColumnRenamed("truth", "sym")
    sets = [[F.col("sym"), F.col("n_name")], [F.col("sym"), F.col("c_mktsegment")], [F.col("sym")]]
    return rows.groupingSets(sets, F.col("sym"), F.col("n_name"), F.col("c_mktsegment")).agg(F.sum(F.col("best").cast("long")).alias("total"))


QUALITY_SQL = "SELECT quality, truth AS sym, CAST(sum(best) AS BIGINT) AS total FROM (SELECT sid, truth, max(u) AS best FROM p GROUP BY sid, truth) JOIN labels ON doc_id = sid // 2147483648 GROUP BY quality, truth"


def quality_query(db: str, name: str) -> None:
    @query(name, lambda: R.with_tables(tables(db), QUALITY_SQL))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        own = DATABASES[db][2]
        matrix = spark.createDataFrame([(t, o, u) for (t, o), u in own.units().items()], "truth int, observed int, p int")
        best = phase1.per_sequence(build(db, spark, sf_dir).frame, matrix)
        labels = S.table(spark, sf_dir, "labels").select("doc_id", "quality")
        joined = best.withColumn("doc_id", F.expr(f"sid DIV {S.LINES}")).join(labels, "doc_id")
        return joined.groupBy("quality", F.col("truth").alias("sym")).agg(F.sum(F.col("best").cast("long")).alias("total"))


quality_query("lines", "match_by_label_quality")


@query("frequent_symbols_brands", lambda: R.with_tables(tables("brands"), f"SELECT CAST(pid AS INT) AS sym, total FROM ({R.frequent(1, 1000, 0.5)})"))
def frequent_symbols_brands(spark: SparkSession, sf_dir: str) -> DataFrame:
    own, source = DATABASES["brands"][2], build("brands", spark, sf_dir)
    matrix = spark.createDataFrame([(t, o, p) for (t, o), p in own.shares().items()], compat.SCHEMA)
    n = source.frame.count()
    kept = phase1.frequent_symbols(phase1.symbol_match(source.frame, matrix, n=n), 0.5)
    return kept.select("sym", F.round(F.col("match") * n * 1000).cast("long").alias("total"))


SAMPLE_SQL = "SELECT sid FROM (SELECT DISTINCT sid FROM s) ORDER BY md5('42:' || sid), sid LIMIT 40"


@query("sample_bottom_n", lambda: R.with_tables(tables("events"), SAMPLE_SQL))
def sample_bottom_n(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sampling.bottom_n(build("events", spark, sf_dir).frame, 40, 42).select("sid")


@query("sample_symbol_match", lambda: R.with_tables([*tables("events"), f"o AS ({SAMPLE_SQL})", "q AS (SELECT * FROM p WHERE sid IN (SELECT sid FROM o))"], f"SELECT pid, k, total FROM ({R.patterns(1, placed='q')})"))
def sample_symbol_match(spark: SparkSession, sf_dir: str) -> DataFrame:
    source = build("events", spark, sf_dir)
    part = S.SequenceDb(sampling.bottom_n(source.frame, 40, 42), 5, "")
    return exact_totals(part, every_pattern(5, 1), Printed())


DELTAS, SAMPLE_SIZES = (0.1, 0.01, 0.001, 0.0001), (1000, 10_000, 20_000, 200_000)


def half_widths_sql() -> str:
    rows = ", ".join(f"(CAST({d} AS DOUBLE), CAST({n} AS BIGINT))" for d in DELTAS for n in SAMPLE_SIZES)
    spreads = f"r AS (SELECT CAST(pid AS INT) AS sym, CAST(total AS DOUBLE) / (n.n * 1000) AS spread FROM ({R.patterns(1)}), n)"
    half = f"SELECT sym, spread, d AS delta, b.n, CAST(round(spread * sqrt(ln(1 / d) / (2 * b.n)) * 1000000) AS BIGINT) AS millionths FROM r, (VALUES {rows}) AS b(d, n)"
    return R.with_tables([*tables("priority"), spreads], half)


@query("chernoff_table", half_widths_sql)
def chernoff_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Half-widths for the match of each priority of orders, the spread of patterns that hold it, by delta and sample size."""
    source = stored(build("priority", spark, sf_dir).frame.select("sid", "syms"), "sequences")
    n = source.where("sid IS NOT NULL").count()
    rows = exact_totals(S.SequenceDb(source, 5, ""), every_pattern(5, 1), DATABASES["priority"][2])
    own = rows.select(F.col("pid").cast("int").alias("sym"), (F.col("total") / F.lit(1000.0 * max(n, 1))).alias("spread"))
    asked = F.array(*(F.struct(F.lit(d).alias("delta"), F.lit(size).cast("long").alias("n"), bounds.epsilon_column(F.col("spread"), d, size).alias("half")) for d in DELTAS for size in SAMPLE_SIZES))
    return own.select("sym", "spread", F.explode(asked).alias("x")).select("sym", "spread", "x.delta", "x.n", F.round(F.col("x.half") * 1_000_000).cast("long").alias("millionths"))


SPREAD_SQL = "SELECT a.pid || '.' || b.pid AS pid, CAST(least(a.total, b.total) AS BIGINT) AS spread FROM ({one}) a, ({one}) b"


@query("restricted_spread_pairs", lambda: R.with_tables(tables("events"), SPREAD_SQL.format(one=R.patterns(1))))
def restricted_spread_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = exact_totals(build("events", spark, sf_dir), every_pattern(5, 1), Printed())
    a, b = rows.select(F.col("pid").alias("p"), F.col("total").alias("x")), rows.select(F.col("pid").alias("q"), F.col("total").alias("y"))
    return a.crossJoin(b).select(F.concat_ws(".", "p", "q").alias("pid"), F.least("x", "y").alias("spread"))  # an alphabet by itself: the result


def label_sql(spread: str, n: int, t: float, delta: float) -> str:
    half = f"{spread} * sqrt(ln(1 / CAST({delta} AS DOUBLE)) / (2 * {n}))"
    return f"""SELECT pid, CASE WHEN mean > {t} + half + 1e-12 THEN 'frequent' WHEN mean < {t} - half - 1e-12 THEN 'infrequent' ELSE 'ambiguous' END AS label
      FROM (SELECT x.pid, CAST(coalesce(y.total, 0) AS DOUBLE) / ({n} * 10000) AS mean, {half} AS half FROM full_pairs x LEFT JOIN sample_pairs y ON x.pid = y.pid)"""


def label_tables() -> list[str]:
    one = R.patterns(1)
    full = f"full_pairs AS (SELECT a.pid || '.' || b.pid AS pid, least(a.total, b.total) / (SELECT CAST(n AS DOUBLE) * 100 FROM n) AS r FROM ({one}) a, ({one}) b)"
    return [*tables("events"), f"o AS ({SAMPLE_SQL})", "q AS (SELECT * FROM p WHERE sid IN (SELECT sid FROM o))", full, f"sample_pairs AS ({R.patterns(2, placed='q')})"]


@query("label_pairs_sample", lambda: R.with_tables(label_tables(), label_sql("x.r", 40, 0.55, 0.1)))
def label_pairs_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pair_labels(spark, sf_dir, "restricted")


def pair_labels(spark: SparkSession, sf_dir: str, spread: str) -> DataFrame:
    source = build("events", spark, sf_dir)
    first = phase1.run(source.frame, fixtures.entries(), 40)
    sample = phase2.Sample(first.sample, 40, fixtures.entries(), 0.55, 0.1, spread, symbol_match=first.match, symbol_top=first.top)
    labels = phase2.Labels()
    sample.judge(every_pattern(5, 2), labels)
    return spark.createDataFrame([(lattice.pid(p), x) for p, x in labels.label.items()], "pid string, label string")


def counted_sql() -> str:
    parts = [f"SELECT '{name}' AS spread, label, count(*) AS n FROM ({label_sql(expr, 40, 0.55, 0.1)}) GROUP BY label" for name, expr in (("restricted", "x.r"), ("unit", "1.0"))]
    return R.with_tables(label_tables(), " UNION ALL ".join(parts))


@query("ambiguous_count_by_spread", counted_sql)
def ambiguous_count_by_spread(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = [pair_labels(spark, sf_dir, x).withColumn("spread", F.lit(x)) for x in ("restricted", "unit")]
    return found[0].unionByName(found[1]).groupBy("spread", "label").agg(F.count("*").alias("n"))


NOISE_SQL = "SELECT s.sym AS truth, x.sym AS observed, count(*) AS n FROM s JOIN ({noisy}) x ON s.sid = x.sid AND s.pos = x.pos GROUP BY s.sym, x.sym"


@query("noise_uniform_rates", lambda: R.with_tables(tables("events"), NOISE_SQL.format(noisy=noise.uniform_sql("SELECT * FROM s", 0.2, 5))))
def noise_uniform_rates(spark: SparkSession, sf_dir: str) -> DataFrame:
    frame = build("events", spark, sf_dir).frame
    noisy = noise.uniform(frame, 0.2, 5)
    both = frame.select("sid", "syms").join(noisy.select("sid", F.col("syms").alias("noisy")), "sid")
    return both.select(F.explode(F.arrays_zip("syms", "noisy")).alias("x")).groupBy(F.col("x.syms").alias("truth"), F.col("x.noisy").alias("observed")).agg(F.count("*").alias("n"))


@query("noise_matrix_columns", lambda: f"SELECT observed, CAST(sum(u) AS BIGINT) AS thousandths, CAST(count(*) AS BIGINT) AS entries FROM ({R.uniform_matrix(25, 880, 5)}) GROUP BY observed")
def noise_matrix_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    units = compat.units(compat.uniform_noise(spark, 25, 0.12), 1000)
    return units.groupBy("observed").agg(F.sum("units").alias("thousandths"), F.count("*").alias("entries"))


PERTURBED_SQL = """WITH c AS ({matrix}), d AS (SELECT observed, u / 1000.0 AS p FROM c WHERE truth = observed),
  t AS (SELECT observed, p, least(1.0, CASE WHEN {up} THEN p * 1.1 ELSE p * 0.9 END) AS q FROM d)
SELECT c.truth, c.observed, CAST(round(CASE WHEN c.truth = c.observed THEN t.q ELSE c.u / 1000.0 * (1 - t.q) / (1 - t.p) END * 1000000) AS BIGINT) AS millionths FROM c JOIN t ON c.observed = t.observed"""


@query("perturbed_matrix", lambda: PERTURBED_SQL.format(matrix=R.uniform_matrix(26, 800, 8), up=noise.draw_sql(42, "t.observed", "0").replace("t.observed", "d.observed") + " % 2 = 0"))
def perturbed_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each column's diagonal a tenth up or down, the rest of the column rescaled."""
    wrong = compat.perturb(compat.uniform_noise(spark, 26, 0.2), 0.1)
    return wrong.select("truth", "observed", F.round(F.col("p") * 1_000_000).cast("long").alias("millionths"))


#: Noise with its matrix in thousandths; one threshold for both models.
ALPHAS = ((0.1, 900, 25), (0.2, 800, 50), (0.4, 600, 100), (0.6, 400, 150))
EQUAL, EQUAL_K = 0.35, 3


def accuracy_sql(by_k: bool) -> str:
    t, own, parts = EQUAL, [R.base(LongSql.events(), identity(5).sql())], []
    own.append(f"reference AS ({R.frequent(EQUAL_K, 1, t)})")
    for i, (alpha, stay, other) in enumerate(ALPHAS):
        own.append(f"x{i} AS ({noise.uniform_sql('SELECT * FROM s', alpha, 5)})")
        for j, (model, scale, matrix) in enumerate((("support", 1, identity(5).sql()), ("match", 1000, R.uniform_matrix(5, stay, other)))):
            own += [f"c{i}{j} AS ({matrix})", f"p{i}{j} AS (SELECT sid, pos, truth, u FROM x{i} JOIN c{i}{j} ON sym = observed)"]
            own.append(f"f{i}{j} AS ({R.frequent(EQUAL_K, scale, t, placed=f'p{i}{j}')})")
            key = ", k" if by_k else ""
            pick = "coalesce(f.k, r.k) AS k, " if by_k else ""
            inner = f"SELECT {pick}f.pid AS fp, r.pid AS rp FROM f{i}{j} f FULL OUTER JOIN reference r ON f.pid = r.pid"
            parts.append(f"SELECT CAST({alpha} AS DOUBLE) AS alpha, '{model}' AS model{key}, count(fp) AS found, count(rp) AS reference, count(CASE WHEN fp = rp THEN 1 END) AS common FROM ({inner})" + (" GROUP BY k" if by_k else ""))
    return R.with_tables(own, " UNION ALL ".join(parts))


def accuracy_rows(spark: SparkSession, sf_dir: str, by_k: bool) -> DataFrame:
    """Both models at one threshold on noisy copies, against support on the data without noise."""
    source, out = workloads.kept(build("events", spark, sf_dir)), None
    reference = mine.support(source.frame, 5, EQUAL, max_k=EQUAL_K).frame(spark)
    for alpha, stay, other in ALPHAS:
        noisy = stored(noise.uniform(source.frame, alpha, 5), "noisy")
        for model, entries in (("support", match.identity_entries(5)), ("match", Noise(5, stay, other).shares())):
            found = mine.levelwise(noisy, entries, EQUAL, max_k=EQUAL_K).frame(spark)
            rows = metrics.agreement(found, reference, ["k"] if by_k else ()).select(F.lit(alpha).alias("alpha"), F.lit(model).alias("model"), *(["k"] if by_k else []), "found", "reference", "common")
            out = rows if out is None else out.unionByName(rows)
    return out


@query("accuracy_completeness_alpha", lambda: accuracy_sql(False))
def accuracy_completeness_alpha(spark: SparkSession, sf_dir: str) -> DataFrame:
    return accuracy_rows(spark, sf_dir, False)


@query("accuracy_by_k", lambda: accuracy_sql(True))
def accuracy_by_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return accuracy_rows(spark, sf_dir, True)


def concealed_sql() -> str:
    own = [R.base(LongSql.events(), identity(5).sql()), f"x AS ({noise.uniform_sql('SELECT * FROM s', 0.2, 5)})", "q AS (SELECT sid, pos, sym AS truth, 1 AS u FROM x)"]
    own += [f"reference AS ({R.frequent(2, 1, 0.9)})", f"found AS ({R.frequent(2, 1, 0.9, placed='q')})"]
    return R.with_tables(own, "SELECT pid, k FROM reference WHERE pid NOT IN (SELECT pid FROM found)")


@query("concealed_patterns", concealed_sql)
def concealed_patterns(spark: SparkSession, sf_dir: str) -> DataFrame:
    source = build("events", spark, sf_dir)
    clean = mine.support(source.frame, 5, 0.9, max_k=2).frame(spark)
    hidden = mine.support(noise.uniform(source.frame, 0.2, 5), 5, 0.9, max_k=2).frame(spark)
    return clean.join(hidden, "pid", "left_anti").select("pid", "k")


@query("topk_patterns", lambda: R.with_tables(tables("events"), f"SELECT pid, total FROM ({R.patterns(2)}) ORDER BY total DESC, pid LIMIT 10"))
def topk_patterns(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = exact_totals(build("events", spark, sf_dir), every_pattern(5, 2), Printed())
    return rows.select("pid", "total").orderBy(F.desc("total"), "pid").limit(10)


RANK_SQL = "SELECT pid, total, rank() OVER w AS r, dense_rank() OVER w AS d, CAST(ntile(4) OVER (ORDER BY total DESC, pid) AS BIGINT) AS quarter FROM ({x}) WINDOW w AS (ORDER BY total DESC)"


@query("rank_patterns", lambda: R.with_tables(tables("events"), RANK_SQL.format(x=R.patterns(2))))
def rank_patterns(spark: SparkSession, sf_dir: str) -> DataFrame:
    from pyspark.sql import Window

    rows = exact_totals(build("events", spark, sf_dir), every_pattern(5, 2), Printed())  # a row for each pattern
    by = Window.orderBy(F.desc("total"))
    return rows.select("pid", "total", F.rank().over(by).cast("long").alias("r"), F.dense_rank().over(by).cast("long").alias("d"), F.ntile(4).over(Window.orderBy(F.desc("total"), "pid")).cast("long").alias("quarter"))


SMALL_PATTERNS: Sequence[Pattern] = ((1,), (2,), (1, 2), (2, 1), (1, 0, 2), (1, 2, 1), (1, 2, 2), (2, 1, 2), (1, 2, 1, 2), (1, 0, 1, 2), (1, 2, 1, 2, 1))


def pattern_values() -> str:
    rows = ", ".join(f"('{lattice.pid(p)}', {list(p)})" for p in SMALL_PATTERNS)
    return f"f AS (SELECT * FROM (VALUES {rows}) AS t(pid, elems))"


SUB = "len(list_filter(range(0, len({q}) - len({p}) + 1), lambda j: len(list_filter(range(1, len({p}) + 1), lambda i: {p}[i] <> 0 AND {p}[i] <> {q}[i + j])) = 0)) > 0"


@query("subpattern_pairs", lambda: R.with_tables([pattern_values()], f"SELECT a.pid AS low, b.pid AS high FROM f a, f b WHERE {SUB.format(p='a.elems', q='b.elems')}"))
def subpattern_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = lattice.frame(spark, SMALL_PATTERNS)
    a, b = rows.select(F.col("pid").alias("low"), F.col("elems").alias("p")), rows.select(F.col("pid").alias("high"), F.col("elems").alias("q"))
    return a.join(b, lattice.is_sub_column(F.col("p"), F.col("q"))).select("low", "high")


@query("maximal_patterns", lambda: R.with_tables([pattern_values()], f"SELECT a.pid FROM f a WHERE NOT EXISTS (SELECT 1 FROM f b WHERE a.pid <> b.pid AND {SUB.format(p='a.elems', q='b.elems')})"))
def maximal_patterns(spark: SparkSession, sf_dir: str) -> DataFrame:
    closed = lattice.frame(spark, border.expand(border.maximal_of_any(SMALL_PATTERNS)))
    return border.maximal_frame(closed).select("pid")


def mined_sql() -> list[str]:
    """The frequent patterns of up to three events with gaps of 1 at most: f has pid, elems, k."""
    elems = "list_transform(string_split(pid, '.'), lambda x: CAST(x AS INT))"
    return [*tables("events"), f"f AS (SELECT pid, {elems} AS elems, k FROM ({R.frequent(3, 100, 0.3, 1)}))"]


def mined_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = mine.levelwise(build("events", spark, sf_dir).frame, fixtures.entries(), 0.3, max_gap=1, max_k=3)
    return lattice.frame(spark, found.frequent)


PARENTS_SQL = """SELECT DISTINCT pid, regexp_replace(regexp_replace(array_to_string(list_transform(elems, lambda x, j: CASE WHEN j = i THEN 0 ELSE x END), '.'), '^(0\\.)+', ''), '(\\.0)+$', '') AS low
FROM (SELECT pid, elems, unnest(range(1, len(elems) + 1)) AS i FROM f WHERE len(list_filter(elems, lambda x: x <> 0)) > 1) WHERE elems[i] <> 0"""


@query("immediate_subpatterns", lambda: R.with_tables(mined_sql(), PARENTS_SQL))
def immediate_subpatterns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What lies one symbol under each frequent pattern of events."""
    rows = mined_events(spark, sf_dir).where("k > 1")
    under = rows.select("pid", F.explode(lattice.parents_column(F.col("elems"))).alias("q"))
    return under.select("pid", F.concat_ws(".", F.transform("q", lambda x: x.cast("string"))).alias("low")).distinct()


def halfway_sql() -> str:
    """Three of five letters, at their places, the commonest letter among them."""
    parts = [f"SELECT [x[{i}], x[{j}], x[{n}]] AS own, x[{i}] || '.{'0.' * (j - i - 1)}' || x[{j}] || '.{'0.' * (n - j - 1)}' || x[{n}] AS pid FROM e" for i, j, n in combinations(range(1, 6), 3)]
    commonest = "y AS (SELECT pid AS s FROM f WHERE k = 1 ORDER BY total DESC, CAST(pid AS INT) LIMIT 1)"
    return R.with_tables([f"f AS ({support_by_windows(5, 0.051)})", commonest, "e AS (SELECT string_split(pid, '.') AS x FROM f WHERE k = 5)"], f"SELECT DISTINCT pid FROM ({' UNION ALL '.join(parts)}), y WHERE list_contains(own, s)")


@query("halfway_layer", halfway_sql)
def halfway_layer(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What lies halfway from the commonest letter of lines to their frequent runs of five letters."""
    found = mine.levelwise(build("lines", spark, sf_dir).frame, match.identity_entries(26), 0.051, max_k=5).match
    letters = sorted((p for p in found if len(p) == 1), key=lambda p: (-found[p], p))
    return lattice.frame(spark, lattice.halfway(letters[:1], sorted(p for p in found if len(p) == 5))).select("pid")


@query("seq_page_tags_profile")
def seq_page_tags_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = S.seq_page_tags(spark, sf_dir)
    return own.frame.agg(F.count("*").alias("n"), F.min("len").alias("shortest"), F.max("len").alias("longest"), F.lit(own.m).alias("m"))


@query("seq_doc_words_profile")
def seq_doc_words_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    return S.seq_doc_words(spark, sf_dir, 500).frame.agg(F.count("*").alias("n"), F.min("len").alias("shortest"), F.max("len").alias("longest"))


@query("seq_conversation_roles_profile", lambda: "SELECT CAST(count(*) AS BIGINT) AS n, CAST(min(len) AS INT) AS shortest, CAST(max(len) AS INT) AS longest FROM (SELECT conv_id, count(*) AS len FROM conversations GROUP BY conv_id)")
def seq_conversation_roles_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    return S.seq_conversation_roles(spark, sf_dir).frame.agg(F.count("*").alias("n"), F.min("len").alias("shortest"), F.max("len").alias("longest"))


def scans(spark: SparkSession, sf_dir: str, threshold: float) -> DataFrame:
    own = workloads.kept(S.seq_page_tags(spark, sf_dir))
    return workloads.miners(spark, own, match.identity_entries(own.m), (threshold,), n=max(1, 2 * own.frame.count() // 5), budget=200).drop("wall_ms", "cpu_ms")


@query("scan_counts")
def scan_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Passes and counted patterns of each miner where patterns are long: tags of pages, at a high threshold."""
    return scans(spark, sf_dir, 0.9)


@query("scan_counts_low")
def scan_counts_low(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same at a low threshold."""
    return scans(spark, sf_dir, 0.5)


@query("doc_lines_long_patterns")
def doc_lines_long_patterns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Long letter runs of whole lines by the three-phase miner."""
    found = mine.three_phase(build("lines", spark, sf_dir).frame, match.identity_entries(26), 0.05, n=4000, max_k=64)
    return found.frame(spark).where("maximal").select("pid", "k", "span", "provenance")


@query("ambiguous_by_sample_size")
def ambiguous_by_sample_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.sample_sizes(spark, build("brands", spark, sf_dir), (250, 500, 1000), (0.1, 0.2, 0.3), 0.08, max_k=2)


@query("spread_kinds")
def spread_kinds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Spreads of long patterns: tags of pages, to more than ten symbols."""
    own = S.seq_page_tags(spark, sf_dir)
    return workloads.spreads(spark, own, match.identity_entries(own.m), 0.7, max(1, 2 * own.frame.count() // 5), max_k=256)


@query("error_rate_delta")
def error_rate_delta(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = workloads.confidence(spark, build("brands", spark, sf_dir), DATABASES["brands"][2].shares(), 0.08, 600, (0.1, 0.01, 0.001, 0.0001), max_k=2, seeds=range(1, 5))
    return own.drop("bucket", "missed_in_bucket").distinct()


@query("missed_histogram")
def missed_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How far over the threshold missed patterns lie, in steps of 5 %, over several draws at a bound that errs."""
    own = workloads.confidence(spark, build("events", spark, sf_dir), Printed().shares(), 0.45, 30, (0.1, 0.5), max_k=3, seeds=range(1, 9))
    return own.groupBy("delta", "bucket").agg(F.sum("missed_in_bucket").alias("missed"))


@query("matrix_error")
def matrix_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.matrix_error(spark, build("events", spark, sf_dir), (0.0, 0.02, 0.05, 0.1, 0.15, 0.2), 0.2, EQUAL, max_k=EQUAL_K)


@query("candidates_by_level")
def candidates_by_level(spark: SparkSession, sf_dir: str) -> DataFrame:
    """To the last level of the longest carrier, tags of pages."""
    return workloads.candidates_by_level(spark, S.seq_page_tags(spark, sf_dir), (0.0, 0.2), 0.5, max_k=64)


@query("robustness_by_size")
def robustness_by_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Patterns of up to twelve symbols under growing noise, at one threshold: tags of pages."""
    return workloads.robustness(spark, S.seq_page_tags(spark, sf_dir), (0.0, 0.1, 0.2, 0.4, 0.6), 0.5, max_k=12, by_size=True)


@query("realistic_noise")
def realistic_noise(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.realistic_noise(spark, build("event_bins", spark, sf_dir), (0.1, 0.3), 0.6, max_k=2)


@query("keyboard_noise")
def keyboard_noise(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Letters of lines typed with slips to neighbouring keys."""
    return workloads.realistic_noise(spark, build("lines", spark, sf_dir), (0.1,), 0.3, max_k=6, rows=workloads.keyboard_channel)


@query("alphabet_sizes")
def alphabet_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Alphabets to ten thousand symbols with a tenth of all pairs compatible; a thousandth of the published sequences."""
    return workloads.alphabet_sizes(spark, (20, 100, 1000, 10_000), 300, 330, 0.3, 200, max_k=3).drop("wall_ms", "cpu_ms")


def by_sample(db, entries, t, run, **options):
    """A miner with a real sample, a third of the database; what the sample calls frequent is counted."""
    data = workloads.kept(db)
    found = run(data.frame, entries, t, n=max(1, data.frame.count() // 3), max_k=256, max_span=256, verify=True, **options)
    missing = [p for p, x in found.match.items() if x is None]
    if missing:
        found.match |= mine.database(data.frame, entries).count(missing, "report")
    return found


SAMPLED = {
    "three_phase_sampled_lines": (mine.three_phase, {"spread": "unit", "budget": 100}),
    "three_phase_greedy_sampled_lines": (mine.three_phase, {"spread": "unit", "budget": 100, "order": "greedy"}),
    "three_phase_implicit_sampled_lines": (mine.three_phase, {"spread": "unit", "budget": 100, "store": "implicit"}),
    "three_phase_halfway_sampled_lines": (mine.three_phase, {"spread": "unit", "budget": 400, "max_layers": 1}),
    "three_phase_restricted_sampled_lines": (mine.three_phase, {"spread": "restricted", "budget": 50}),
    "three_phase_bernstein_sampled_lines": (mine.three_phase, {"spread": "unit", "bound": "bernstein", "budget": 50}),
    "sampled_levelwise_sampled_lines": (mine.sampled_levelwise, {"spread": "unit", "budget": 400}),
}


def sampled_query(name: str, run: Callable, options: dict) -> None:
    @query(name, lambda: support_by_windows(12, 0.15))
    def go(spark: SparkSession, sf_dir: str) -> DataFrame:
        found = by_sample(build("lines", spark, sf_dir), match.identity_entries(26), 0.15, run, **options)
        rows = [(lattice.pid(p), lattice.size(p), round(x * found.ledger.rows)) for p, x in sorted(found.match.items())]
        return spark.createDataFrame(rows, "pid string, k int, total long")


for _name, (_run, _options) in SAMPLED.items():
    sampled_query(_name, _run, _options)


# A signature of four letters with gaps of 2, 5 and 2, as a regular expression of letters too.
SIGNATURE = (20, 0, 0, 5, 0, 0, 0, 0, 0, 1, 0, 0, 14)
SIGNATURE_TEXT = "t..e.....a..n"


@query("gapped_signature_lines", lambda: f"SELECT '{lattice.pid(SIGNATURE)}' AS pid, CAST(count(*) AS BIGINT) AS total FROM ({S.letters_sql()}) WHERE regexp_matches(own, '{SIGNATURE_TEXT}')")
def gapped_signature_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines that hold a signature of four letters at fixed distances."""
    return exact_totals(build("lines", spark, sf_dir), {SIGNATURE}, identity(26)).select("pid", "total")


# What mutates into what among nine symbols, in tenths.
MUTATIONS = {(s, s): 10 if s not in (4, 5, 6) else 8 for s in range(1, 10)} | {(1, 4): 2, (2, 5): 2, (3, 6): 2}
NINE_BINS = "CAST(least(9, greatest(1, CAST(floor(log2(greatest(value, 1.0))) AS INT) + 1)) AS INT)"


def mutated_long() -> str:
    return S.long_sql("events", "user_id", ["ts", "event_id"], NINE_BINS)


@query("hidden_substitution", lambda: R.with_tables([R.base(mutated_long(), R.values_matrix(MUTATIONS)), "q AS (SELECT sid, pos, sym AS truth, 1 AS u FROM s)"], f"SELECT CAST(coalesce(sum(total), 0) AS BIGINT) AS match_total, CAST((SELECT coalesce(sum(total), 0) FROM ({R.patterns(3, placed='q')}) WHERE pid = '1.2.3') AS BIGINT) AS support_total FROM ({R.patterns(3)}) WHERE pid = '1.2.3'"))
def hidden_substitution(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A pattern of users' values in nine bins that mutations hide from support and that match still sees."""
    db = S.seq_event_bins(spark, sf_dir, 9).frame
    seen, exact = (match.totals(db, [(1, 2, 3)], own, exact=True).select(F.col("total").alias(name)) for own, name in ((MUTATIONS, "match_total"), (match.identity_entries(9), "support_total")))
    return seen.crossJoin(exact)  # one row by one row


CHILDREN_SQL = """SELECT pid || '.' || repeat('0.', g) || s AS pid FROM q, y, range(0, 2) AS t(g) WHERE span + g + 1 <= 4
  UNION SELECT s || '.' || repeat('0.', g) || pid FROM q, y, range(0, 2) AS t(g) WHERE span + g + 1 <= 4
  UNION SELECT split_part(pid, '.', 1) || '.' || s || '.' || split_part(pid, '.', 3) FROM q, y WHERE span = 3"""


@query("children_patterns", lambda: R.with_tables([*tables("events"), f"f AS ({R.frequent(2, 100, 0.6, 1)})", "q AS (SELECT * FROM f WHERE k = 2)", "y AS (SELECT pid AS s FROM f WHERE k = 1)"], CHILDREN_SQL))
def children_patterns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Everything one frequent symbol above the frequent pairs of events, within a gap of 1 and a span of 4."""
    found = mine.levelwise(build("events", spark, sf_dir).frame, fixtures.entries(), 0.6, max_gap=1, max_k=2).frequent
    symbols = sorted(p[0] for p in found if len(p) == 1)
    return lattice.frame(spark, {c for p in found if len(p) > 1 for c in lattice.children(p, symbols, 1, 4)}).select("pid")


@query("minimal_patterns", lambda: R.with_tables([pattern_values()], f"SELECT a.pid FROM f a WHERE NOT EXISTS (SELECT 1 FROM f b WHERE len(list_filter(b.elems, lambda x: x <> 0)) + 1 = len(list_filter(a.elems, lambda x: x <> 0)) AND {SUB.format(p='b.elems', q='a.elems')})"))
def minimal_patterns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lattice.frame(spark, border.minimal(SMALL_PATTERNS)).select("pid")


@query("covered_patterns", lambda: R.with_tables(mined_sql(), f"SELECT DISTINCT a.pid FROM f a JOIN f b ON b.k = 3 AND {SUB.format(p='a.elems', q='b.elems')}"))
def covered_patterns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Frequent patterns of events under the frequent triples."""
    rows = mined_events(spark, sf_dir)
    return border.covered_frame(rows, rows.where("k = 3")).select("pid")


OCCUR_SQL = "SELECT CAST(count(DISTINCT a.sid) FILTER (WHERE a.sym = 1 AND b.sym = 2 AND c.sym = 4) AS BIGINT) AS exact, CAST(count(DISTINCT a.sid) AS BIGINT) AS degraded FROM s a JOIN s b ON b.sid = a.sid AND b.pos = a.pos + 1 JOIN s c ON c.sid = a.sid AND c.pos = a.pos + 3 JOIN c x ON x.truth = 1 AND x.observed = a.sym JOIN c y ON y.truth = 2 AND y.observed = b.sym JOIN c z ON z.truth = 4 AND z.observed = c.sym"


@query("occurrences_events", lambda: R.with_tables(tables("events"), OCCUR_SQL))
def occurrences_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sequences with an exact and with a degraded occurrence of a gapped pattern."""
    table, elems = E.dense(fixtures.matrix(spark), 5), F.array(*(F.lit(x) for x in (1, 2, 0, 4)))
    rows = build("events", spark, sf_dir).frame
    return rows.agg(F.count_if(E.contains(elems, F.col("syms"))).alias("exact"), F.count_if(E.matches(elems, F.col("syms"), table, 5)).alias("degraded"))


@query("log_match_fig4", lambda: R.with_tables(tables("events"), f"SELECT pid, total FROM ({R.patterns(2)})"))
def log_match_fig4(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The engine of logarithms with the worked matrix, on events."""
    source = stored(build("events", spark, sf_dir).frame.select("sid", "syms"), "sequences")
    n = source.count()
    own = match.database_match(source, every_pattern(5, 2), fixtures.matrix(spark), "log", n)
    return own.select("pid", F.round(F.col("match") * n * 10_000).cast("long").alias("total")).where("total > 0")


@query("anchored_match_events", lambda: R.with_tables(tables("events"), f"SELECT pid, total FROM ({R.patterns(3)})"))
def anchored_match_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The engine that starts at each pattern's rarest element."""
    found = match.totals(build("events", spark, sf_dir).frame, every_pattern(5, 3), Printed().shares(), engine="anchor").where("total > 0")
    return found.select("pid", F.round(F.col("total") * 1_000_000).cast("long").alias("total"))


@query("chunked_match_flags", lambda: R.with_tables(tables("flags"), f"SELECT pid, total FROM ({R.patterns(2)})"))
def chunked_match_flags(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Long sequences in overlapping pieces: the same totals."""
    pieces = match.chunk(build("flags", spark, sf_dir).frame, 50, 1)
    return exact_totals(S.SequenceDb(pieces, 6, ""), every_pattern(6, 2), DATABASES["flags"][2]).drop("k")


GROUPS_SQL = """WITH b AS (SELECT row_number() OVER (ORDER BY p_brand) AS i FROM (SELECT DISTINCT p_brand FROM part WHERE p_brand IS NOT NULL)), g AS (SELECT i, count(*) OVER (PARTITION BY (i - 1) // 5) AS n FROM b)
SELECT CAST(a.i AS INT) AS truth, CAST(b.i AS INT) AS observed, CAST(CASE WHEN a.n = 1 THEN 1000 WHEN a.i = b.i THEN 880 ELSE round(120.0 / (a.n - 1)) END AS BIGINT) AS thousandths FROM g a JOIN g b ON (a.i - 1) // 5 = (b.i - 1) // 5"""


@query("group_noise_matrix", lambda: GROUPS_SQL)
def group_noise_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Confusion within groups of five brands, of all that parts have."""
    brands = S.table(spark, sf_dir, "part").select("p_brand").where("p_brand IS NOT NULL").distinct()
    numbered = brands.select(F.row_number().over(Window.orderBy("p_brand")).alias("sym"))  # a row for each brand
    symbols = numbered.select("sym", F.expr("(sym - 1) DIV 5").alias("grp"))
    return compat.from_groups(symbols, 0.12).select("truth", "observed", F.round(F.col("p") * 1000).cast("long").alias("thousandths"))


POSTERIOR_SQL = "WITH w AS (SELECT truth, observed, u * prior AS joint FROM ({matrix}) JOIN (VALUES (1, 4), (2, 3), (3, 2), (4, 1)) AS v(sym, prior) ON truth = sym) SELECT truth, observed, CAST(round(1000000.0 * joint / sum(joint) OVER (PARTITION BY observed)) AS BIGINT) AS millionths FROM w"


@query("posterior_matrix", lambda: POSTERIOR_SQL.format(matrix=R.uniform_matrix(4, 700, 100)))
def posterior_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """True given observed, from a channel and unequal shares of the symbols."""
    prior = spark.createDataFrame([(1, 0.4), (2, 0.3), (3, 0.2), (4, 0.1)], "sym int, share double")
    found = compat.posterior(compat.uniform_noise(spark, 4, 0.3).withColumnRenamed("p", "q"), prior)
    return found.select("truth", "observed", F.round(F.col("p") * 1_000_000).cast("long").alias("millionths"))


LABELS_SQL = "SELECT CAST(i AS INT) AS hundredths, customers, CAST(round(half * 1000000) AS BIGINT) AS half, CASE WHEN i / 100.0 > 0.5 + half + 1e-12 THEN 'frequent' WHEN i / 100.0 < 0.5 - half - 1e-12 THEN 'infrequent' ELSE 'ambiguous' END AS label, CAST(round(0.5 * power((0.9 * 0.9 + 0.01 / 4), i) * 1000000) AS BIGINT) AS calibrated FROM (SELECT i, customers, i / 100.0 * sqrt(ln(1000.0) / 400) AS half FROM m)"


MEANS_SQL = "m AS (SELECT i, count(*) AS customers FROM (SELECT 100 * count(CASE WHEN sym IN (1, 2) THEN 1 END) // count(*) AS i FROM s GROUP BY sid) GROUP BY i)"


@query("bound_columns", lambda: R.with_tables([*tables("priority"), MEANS_SQL], LABELS_SQL))
def bound_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Half-widths, labels and calibrated thresholds as expressions, for each share that urgent and high orders have of a customer's."""
    share = F.expr("CAST(100L * size(filter(syms, x -> x IN (1, 2))) DIV len AS INT)")
    rows = build("priority", spark, sf_dir).frame.groupBy(share.alias("hundredths")).agg(F.count("*").alias("customers"))
    mean = F.col("hundredths") / 100.0
    half = bounds.epsilon_column(mean, 0.001, 200)
    return rows.select("hundredths", "customers", F.round(half * 1_000_000).cast("long").alias("half"), bounds.label_column(mean, 0.5, half).alias("label"), F.round(compat.calibrated_threshold(0.5, F.col("hundredths"), 0.1, 5) * 1_000_000).cast("long").alias("calibrated"))


@query("stream_symbol_match")
def stream_symbol_match(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tracker.symbol_match_now(spark, f"{sf_dir}/events.parquet", fixtures.matrix(spark))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The three-phase miner on all letters of document lines; the threshold leaves room for the half-width of the sample."""
    return mine.three_phase(build("lines", spark, sf_dir).frame, match.identity_entries(26), 0.1, n=1500, max_k=64).frame(spark)


def queries() -> dict[str, Query]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return {name: make() for name, make in ORACLES.items()}
