import numpy as np
import pytest

from sharebatch.llm import pii as P


def _field(deficit):
    field = P.SkipChainField()
    field.weights[:] = 0
    field.weights[1, 0] = deficit
    field.skip = np.eye(len(P.LABELS)) * P.REPEAT
    return field


@pytest.mark.parametrize("times", [1, 3, 20, 200])
@pytest.mark.parametrize("deficit", [0.0, 1.0, 3.0])
@pytest.mark.parametrize("at", [0, 1])
def test_one_mention_reaches_every_repeat(times, deficit, at):
    place = at * (times // 2)  # the mention comes first, or in the middle
    row = [P.Unit(1000 * i, 1000 * i + 9, 4 if i == place else 0, "a", (1,)) for i in range(times + 1)]
    got = _field(deficit).marginals([row])
    assert (got[:, 4] >= P.THRESHOLD).all()


def test_many_repeats_in_a_text():
    text = "Call +49 170 5553311 today." + " Again: 0170 5553311 is the number, as said on this page before." * 200
    row = P.units(text, P.base_spans(text))
    assert [u.label for u in row] == [4] + [0] * 200 and len({u.key for u in row}) == 1
    field = _field(0.0)
    field.weights[row[1].features[0], 0] = 3.0
    assert (field.marginals([row])[:, 4] >= P.THRESHOLD).all()


def test_mentions_weigh_as_edges_and_disagree():
    field = _field(1.0)
    row = [P.Unit(1000 * i, 1000 * i + 9, y, "a", (1,)) for i, y in enumerate((4, 0, 4, 3, 0))]
    scores = np.array([1.0, 0, 0, P.REPEAT, 2 * P.REPEAT])
    want = np.exp(scores - scores.max()) / np.exp(scores - scores.max()).sum()
    got = field.marginals([row, [P.Unit(0, 9, 0, "a", (1,))]])
    assert got[1] == pytest.approx(want) and got[4] == pytest.approx(want)
    assert got[5, 0] == pytest.approx(np.e / (np.e + 4))  # another document's mentions do not count


def test_messages_run_until_they_settle():
    field = _field(0.0)
    field.chain = np.eye(len(P.LABELS)) * 3.0
    # a recognised neighbour of the first repeat; the key itself is never recognised
    row = [P.Unit(0, 9, 4, "b", (1,))] + [P.Unit(20 + 1000 * i, 29 + 1000 * i, 0, "a", (1,)) for i in range(30)]
    got, longer = field.marginals([row]), field.marginals([row], rounds=2000)
    assert got == pytest.approx(longer, abs=1e-3) and got[-1, 4] > 0.8
