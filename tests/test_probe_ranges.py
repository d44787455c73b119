"""Tasks that hold a range of keys draw only the probes that can fall into it, and find the same active anchors."""

import numpy as np
import pytest
from test_sorting import relation, tables  # noqa: F401

from nearorder.functions import generators as G
from nearorder.functions.keys import SortKey
from nearorder.operators import tester


@pytest.mark.parametrize("eligible", [True, False])
def test_key_ranges_find_the_same_anchors(spark, tables, monkeypatch, eligible):  # noqa: F811
    for sql in (G.jitter(13, 50), f"SELECT pos, o_orderkey AS nkey FROM ({G.REVERSE}) r"):
        r, key = relation(spark, sql, "nkey"), SortKey.of("nkey")
        wanted = tester.tolerant_test(r, key, 30, 20, trials=2, eligible=eligible)
        assert wanted.active
        for chunk in (100, 1 << 22):
            with monkeypatch.context() as m:
                m.setattr(tester, "LOOKUP", 0)
                m.setattr(tester, "CHUNK", chunk)
                assert tester.tolerant_test(r, key, 30, 20, trials=2, eligible=eligible) == wanted


def test_narrow_widths_reach_few_ranges():
    draws, n, size = tester.Draws(1 << 20, tester.Constants(1000, 40, 2.0), 100, 1, False, True), 1 << 20, 1 << 16
    ids = np.arange(1000)
    places = draws.places(ids)
    apos = np.sort(places)
    for w in draws.shape[1]:
        drawn = 0
        for side in (1, -1):
            to = places[:, None] + side * draws.offsets(ids, [w])[:, 0]
            for lo in range(0, n, size):
                part = draws.reach(apos, lo, lo + size - 1, w, side)
                met = places[((to >= lo) & (to < lo + size)).any(axis=1)]
                assert np.isin(met, apos[part]).all()  # no probe of the range is left out
                drawn += part.stop - part.start
        assert drawn <= 2 * 1000 * (2 + w / size)  # all ranges drew all 1000 anchors before
