from partfuse import sources as S
from partfuse.ml import PartitionFusion


def test_estimator(spark):
    t = S.orders_mixed(spark, "/root/testdata/sf0.001")
    model = PartitionFusion(list(t.sources), method="average_merge").fit(t.df)
    assert model.summary.first()["n"] == 1500
    out = model.transform(t.df)
    assert out.count() == 1500 and out.filter("cluster is not null").count() > 1000
