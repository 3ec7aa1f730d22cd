"""Queries against their DuckDB oracles at the smallest scale, the contract and the streams."""

import pytest

import __spark_entry__ as entry
from noisyseq.operators import kernel
from noisyseq.plans import catalog
from noisyseq.sources import fixtures
from noisyseq.sources import sequences as S
from noisyseq.streaming import tracker

DATA = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Oracles that stand for each kind of query; all of them run in the driver's gate.
CHECKED = [
    "match_fig4_k2",
    "match_events_k3",
    "match_events_k2_gap3",
    "support_brands_k2",
    "support_lines_k2",
    "symbol_match_lines",
    "symbol_match_embeddings",
    "seq_event_bins_profile",
    "frequent_levelwise_events",
    "frequent_border_events",
    "lookahead_frequent_events",
    "three_phase_frequent_events",
    "three_phase_implicit_events",
    "sampled_levelwise_frequent_events",
    "candidates_triples_events",
    "segment_redistribution",
    "phase1_trace",
    "phase1_cumulative",
    "best_alignment_events",
    "match_minus_support_events",
    "match_by_segment_cube",
    "label_pairs_sample",
    "noise_uniform_rates",
    "accuracy_by_k",
    "rank_patterns",
    "subpattern_pairs",
    "maximal_patterns",
    "immediate_subpatterns",
    "halfway_layer",
    "match_by_label_quality",
    "support_levelwise_lines",
    "three_phase_sampled_lines",
    "three_phase_greedy_sampled_lines",
    "three_phase_implicit_sampled_lines",
    "sampled_levelwise_sampled_lines",
    "frequent_symbols_brands",
    "perturbed_matrix",
    "gapped_signature_lines",
    "hidden_substitution",
    "children_patterns",
    "minimal_patterns",
    "covered_patterns",
    "occurrences_events",
    "log_match_fig4",
    "anchored_match_events",
    "chunked_match_flags",
    "group_noise_matrix",
    "posterior_matrix",
    "bound_columns",
]


@pytest.fixture(scope="module")
def duck():
    duckdb = pytest.importorskip("duckdb")
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{DATA}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", CHECKED)
def test_oracle(spark, duck, name):
    found = catalog.queries()[name](spark, DATA)
    columns = sorted(found.columns)
    own = sorted(tuple(map(str, (r[c] for c in columns))) for r in found.collect())
    truth = duck.sql(catalog.oracle_sql()[name])
    assert sorted(truth.columns) == columns
    assert own == sorted(tuple(map(str, r)) for r in truth.select(*(f'"{c}"' for c in columns)).fetchall())


def test_contract(spark):
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert entry.entry(spark).count() > 0


def test_stream_equals_batch(spark):
    streamed = {r.sym: r.total for r in tracker.symbol_match_now(spark, f"{DATA}/events.parquet", fixtures.matrix(spark)).collect()}
    batch = {r.sym: r.total for r in catalog.queries()["symbol_match_events"](spark, DATA).collect()}
    assert streamed == batch


def test_sessions_keep_what_windows_need():
    entries, patterns = fixtures.entries(), [(1, 2), (2, 0, 1), (3,)]
    whole = tracker.Session(patterns, kernel.Matrix(entries))
    whole.add([1, 2, 3, 1, 2, 2, 1])
    parts = tracker.Session(patterns, kernel.Matrix(entries))
    for piece in ([1], [2, 3], [1, 2, 2], [1]):
        parts.add(piece)
    assert whole.best == parts.best and len(parts.tail) == 2


def test_tracked_sessions_close(spark, tmp_path):
    events = S.table(spark, DATA, "events").where("user_id <= 3").repartition(1)
    events.write.parquet(f"{tmp_path}/events.parquet")
    stream = tracker.event_stream(spark, f"{tmp_path}/events.parquet").select("ts", "sid", "event_id", "sym")
    run = tracker.track(stream, [(1, 2)], fixtures.entries()).writeStream.format("memory").queryName("tracked").option("checkpointLocation", f"{tmp_path}/c").outputMode("append").trigger(availableNow=True).start()
    run.awaitTermination()
    assert spark.table("tracked").columns == ["sid", "ended", "pid", "value", "symbols"]


def test_reading_and_writing(spark, tmp_path):
    db = fixtures.sequences(spark)
    for fmt in ("parquet", "orc", "json", "csv"):
        S.write_sequences(db, f"{tmp_path}/{fmt}", fmt)
        assert sorted(map(tuple, ((r.sid, tuple(r.syms)) for r in S.read_sequences(spark, f"{tmp_path}/{fmt}", fmt).collect()))) == [(i, s) for i, s in enumerate(fixtures.SEQUENCES, 1)]
    (tmp_path / "x.fasta").write_text(">one\nabc\nd\n>two\nba\n")
    assert sorted(tuple(r.syms) for r in S.read_sequences(spark, f"{tmp_path}/x.fasta", "fasta").collect()) == [(1, 2, 3, 4), (2, 1)]
