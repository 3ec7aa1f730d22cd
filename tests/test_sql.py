"""The SQL surface gives what the engines give."""

import pytest

from noisyseq.functions import bounds, lattice, sql
from noisyseq.operators import match
from noisyseq.sources import fixtures


def test_sql_functions(spark):
    sql.register(spark, fixtures.matrix(spark), 5)
    fixtures.sequences(spark).createOrReplaceTempView("sequences")
    patterns = [(1, 2), (3, 2, 2, 1), (2, 0, 1)]
    lattice.frame(spark, patterns).createOrReplaceTempView("patterns")
    n = len(fixtures.SEQUENCES)
    rows = spark.sql(f"SELECT pid, sum(match_of(syms, elems)) / {n} AS match, sum(CAST(support_of(syms, elems) AS INT)) / {n} AS support FROM sequences CROSS JOIN patterns GROUP BY pid").collect()
    expected = {r.pid: (r.match, r.support) for r in match.compare(fixtures.sequences(spark), patterns, fixtures.matrix(spark), 5).collect()}
    for r in rows:
        assert (r.match, r.support) == pytest.approx(expected[r.pid])
    one = spark.sql("SELECT is_subpattern(array(1, 0, 3), array(1, 2, 3)) AS a, is_subpattern(array(1, 3), array(1, 2, 3)) AS b, chernoff_eps(1, 0.0001, 10000) AS e").first()
    assert (one.a, one.b) == (True, False) and one.e == pytest.approx(bounds.epsilon(1, 1e-4, 10_000))
    assert spark.sql("SELECT * FROM halfway_patterns(array(1), array(1, 2, 3, 4, 5))").count() == 6
    assert spark.sql("SELECT * FROM sub_patterns(array(1, 2, 3), 0)").count() == 6
