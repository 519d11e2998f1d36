"""Weekly walks of suppliers, which the baselines work on."""

from collections import defaultdict
from datetime import datetime, timedelta

from segmatch.sources.series import walk_supp

MONDAY = datetime(1995, 1, 2)


def lineitem(spark, path, rows):
    spark.createDataFrame(rows, "l_suppkey long, l_shipdate timestamp_ntz, l_quantity double").coalesce(3).write.parquet(f"{path}/lineitem.parquet")
    return str(path)


def test_lines_are_added_up_once_behind_the_shuffle(spark, sf001):
    """Added up before it as well, lines of which there are two a week cost more than the shuffle of all of them."""
    steps = [x.strip(" +-:*()0123456789") for x in walk_supp(spark, sf001)._jdf.queryExecution().sparkPlan().toString().splitlines()]
    kinds = [x.split("(")[0].split(" ")[0] for x in steps]
    sums = [k for k, x in enumerate(kinds) if x == "HashAggregate"]
    assert any("REPARTITION_BY_COL" in x for x in steps[max(sums) :]) and not any("Exchange" in x for x in kinds[min(sums) : max(sums)])


def test_walks_of_uneven_suppliers(spark, tmp_path):
    """One supplier with most lines, one with one, weeks without lines, missing quantities: as a plain count gives them."""
    rows = [(1, MONDAY + timedelta(hours=5 * k % 8000), float(k % 50 + 1)) for k in range(3000)] + [(2, MONDAY + timedelta(days=6, hours=23), 7.0)]
    rows += [(3, MONDAY + timedelta(days=40 * k), None if k == 2 else 50.0) for k in range(4)] + [(3, MONDAY + timedelta(days=80, hours=1), 1.0)]
    sums = defaultdict(int)
    for key, t, q in rows:
        sums[key, t - timedelta(days=t.weekday(), hours=t.hour)] += 0 if q is None else int(2 * q - 51)
    want, before = [], {}
    for key, t in sorted(sums):
        i, v = before.get(key, (-1, 2000))
        before[key] = (i + 1, v + sums[key, t])
        want.append((key, before[key][0], t, before[key][1]))
    found = walk_supp(spark, lineitem(spark, tmp_path, rows)).collect()
    assert sorted((r.key, r.i, r.t.replace(tzinfo=None), r.v) for r in found) == want
