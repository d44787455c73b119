"""The fewest removals of each group, against the exact measure on the group's rows in order."""

from collections import defaultdict

from nearorder import workloads
from nearorder.functions import arrays
from nearorder.functions import generators as G


def test_removals_of_each_group(spark, sf):
    got = {r.g: (r.n, r.k) for r in workloads.QUERIES["removals_by_group_k"](spark, sf).collect()}
    workloads.views(spark, sf)
    groups = defaultdict(list)
    for r in spark.sql(f"SELECT pos, nkey FROM ({G.jitter(97, 50)}) j").orderBy("pos").collect():
        groups[r.pos % 50].append(r.nkey)
    want = {g: (len(keys), arrays.exact_k(keys, 3)) for g, keys in groups.items()}
    assert got == want and any(k for _, k in want.values())
    sizes = workloads.QUERIES["removals_by_group"](spark, sf)
    assert sizes.columns == ["g", "n"] and {r.g: r.n for r in sizes.collect()} == {g: n for g, (n, _) in want.items()}
