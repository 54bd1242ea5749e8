"""Tests of what the second review found."""

from gapseg.operators import tune


def test_strong_curve_of_many_bins(spark):
    rows = [("x", lo, lo + d, lo % 3, d % 4) for lo in range(0, 900, 7) for d in (0, 5, 60, 100)]
    hist = spark.createDataFrame(rows, "lang string, lo_bin long, hi_bin long, n0 long, n1 long")
    got = {r.t: (r.up, r.up_wrong, r.down, r.down_wrong) for r in tune.strong_curve(hist, 50).collect()}
    up = lambda t, f: sum(f(r) for r in rows if r[1] >= t)
    down = lambda t, f: sum(f(r) for r in rows if r[2] <= t)
    n, n0, n1 = (lambda r: r[3] + r[4]), (lambda r: r[3]), (lambda r: r[4])
    assert got == {t: (up(t, n), up(t, n0), down(t, n), down(t, n1)) for t in range(0, 1001, 50)}
    met = tune.strong_curve(hist, 50)._jdf.queryExecution().optimizedPlan().toString()
    assert met.count("Aggregate") == 2
