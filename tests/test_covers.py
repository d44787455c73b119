"""Smallest covers of any number of rows, the same as by trying all sets."""

import random

from nearorder.functions import arrays
from nearorder.functions.keys import SortKey
from nearorder.operators import measure
from nearorder.sources.positioned import POS, PositionedRelation


def test_covers_are_smallest_and_leave_no_conflict():
    rng = random.Random(5)
    for _ in range(150):
        n, ell = rng.randint(0, 9), rng.randint(1, 4)
        keys = [rng.randint(0, 6) for _ in range(n)]
        pairs, gone = arrays.exact_cover(keys, ell), set(arrays.removal_set(keys, ell))
        assert len(pairs) == len(gone) == arrays.brute_k(keys, ell) and all(keys[i] > keys[j] and j - i >= ell for i, j in pairs)
        assert len({i for i, _ in pairs}) == len({j for _, j in pairs}) == len(pairs)
        assert all(i in gone or j in gone for i, j in arrays.conflicts(keys, ell))
    keys = [rng.randint(0, 3000) + i // 4 for i in range(12000)]
    assert len(arrays.removal_set(keys, 32)) == len(arrays.exact_cover(keys, 32)) == arrays.exact_k(keys, 32)


def test_covers_have_no_row_limit(spark):
    df = spark.range(250_000).selectExpr(f"id AS {POS}", "id + (CASE WHEN id % 5 = 0 THEN 300 ELSE 0 END) + id % 7 * 20 AS k")
    r, key = PositionedRelation.from_column(df, POS, 2), SortKey.of("k")
    cover = measure.removal_cover(r, key, 32)
    fixed = measure.repair_keys(r, "k", cover, 32)
    assert cover.count() == measure.exact_k(r, key, 32) > 0
    assert measure.violating_rows(PositionedRelation(fixed), key, 32).isEmpty()
