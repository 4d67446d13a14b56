"""Streams drained over files equal the batch result."""

import pytest

from contrastry.streaming import windows

from test_relational import SF, agree, db  # noqa: F401


@pytest.mark.parametrize("name", ["s_tumbling", "s_session", "s_dedup", "s_stateful", "s_decayed", "s_stream_contrast"])
def test_stream_equals_batch(spark, db, name):  # noqa: F811
    agree(windows.QUERIES[name](spark, SF), db, windows.ORACLE_SQL[name])
