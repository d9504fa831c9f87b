"""Measures and SQL functions."""

from fwdshift import metrics
from fwdshift.functions import udx


def test_measures(spark):
    t = spark.createDataFrame([(i, s) for i, s in enumerate([0.005, 0.5, 0.6, 2.0])], "update int, seconds double")
    assert tuple(metrics.distribution(t).first())[:4] == (4, 0.75, 0.25, 0.55)
    assert metrics.speedup(t, t).where("factor <> 1").count() == 0
    assert metrics.disagreement(t, t).count() == 0
    d = spark.createDataFrame([(3, lo, 24, p, s) for lo in (0, 256) for p, s in ((1, -1), (2, 1))], "node long, lo long, plen int, port int, diff int")
    assert tuple(metrics.batching_counts(d).first()) == (3, 2, 1)
    assert metrics.change_sizes(d, d).first()["share"] == 1.0
    h = spark.createDataFrame([(0, 1), (0, 0), (0, 11), (1, 50)], "edits long, n long")
    assert [round(x, 2) for x in metrics.churn_shares(h).first()] == [3, 0.67, 0.33]
    timer = metrics.Timer()
    with timer("a"):
        t.count()
    assert timer.frame(spark).first()["label"] == "a"


def test_sql_functions(spark):
    udx.register(spark)
    got = [tuple(r) for r in spark.sql("SELECT * FROM split_interval(5, 18) ORDER BY lo").collect()]
    cover = [x for lo, n in got for x in range(lo, lo + (1 << (32 - n)))]
    assert cover == list(range(5, 19)) and all(lo % (1 << (32 - n)) == 0 for lo, n in got)
    assert spark.sql("SELECT * FROM expand_prefix(256, 24, 26)").count() == 4
    assert spark.sql("SELECT ip_text(ip_parse('10.1.2.3')), prefix_hi(256, 24)").first()[:] == ("10.1.2.3", 511)
