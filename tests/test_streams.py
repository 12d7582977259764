"""Streams equal their batch twins."""

from pyspark.sql import functions as F

from slicegraph.queries.streams import R, _batch
from slicegraph.streaming import streams as S


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_windows(spark, sf):
    batch = _batch(spark, sf)
    assert rows(R.queries["st_tumbling"](spark, sf)) == rows(S.tumbling(batch))
    assert rows(R.queries["st_session"](spark, sf)) == rows(S.sessions(batch))


def test_reservoir_is_bounded(spark, sf):
    got = R.queries["st_reservoir"](spark, sf)
    assert got.agg(F.max(F.size("sample"))).first()[0] <= 5


def test_restart_reads_each_row_once(spark, sf):
    assert R.queries["st_modes_restart"](spark, sf).count() == _batch(spark, sf).count()


def test_late_rows_are_counted(spark, sf):
    r = R.queries["st_late"](spark, sf).first()
    assert r.dropped > 0 and r.kept + r.dropped == _batch(spark, sf).count()
