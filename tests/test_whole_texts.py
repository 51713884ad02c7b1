from collections import Counter
from unittest.mock import MagicMock

import pytest

from sharebatch.plans import catalog
from sharebatch.sources.tables import table
from sharebatch.streaming import collect as C


@pytest.mark.parametrize("name", ["share_blackbox_map", "share_blackbox_reduce"])
def test_black_boxes_read_all_words(spark, sf, name):
    words = [[w for w in r["text"].split()] for r in table(spark, sf, "conversations").select("text").collect()]
    assert max(map(len, words)) > 50
    want = Counter((1, w[0]) for row in words for w in row) + Counter((2, w[0]) for row in words for w in row if len(w) > 6)
    got = {(r["job_id"], r["key"]): r["agg"] for r in catalog.queries()[name](spark, sf).collect()}
    assert got == {k: float(n) for k, n in want.items()}


def test_streams_are_read_to_their_end():
    ended = []
    query = MagicMock()
    query.awaitTermination.side_effect = lambda *limit: None if limit else ended.append(True)  # slower than any limit
    type(query).isActive = property(lambda self: not ended)
    stream = MagicMock()
    stream.writeStream.format().queryName().outputMode().options().trigger().start.return_value = query
    C.run_to_end(stream, "slow")
    assert ended


def test_a_stream_that_has_not_ended_is_no_result():
    query = MagicMock(isActive=True)
    stream = MagicMock()
    stream.writeStream.format().queryName().outputMode().options().trigger().start.return_value = query
    with pytest.raises(RuntimeError):
        C.run_to_end(stream, "stuck")
    query.stop.assert_called_once()
    assert C.run_to_end(stream, "timed", seconds=1) is stream.sparkSession.table.return_value
