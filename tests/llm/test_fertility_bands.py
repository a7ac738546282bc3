from crowdgraph.llm import fertility, registry

SF = "/root/testdata/sf0.01"


def test_fitted_bands_reject_low_quality_and_keep_trusted(spark):
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    got = registry.op3_tokeniser_fertility(spark, SF)
    by = {r.quality: r for r in fertility.rejections(got, labels).collect()}
    low, good = by[0], by[1]
    assert low.out_of_band >= 0.5 * (low.texts - low.base_failed) > 0
    assert good.out_of_band <= 0.05 * (good.texts - good.base_failed)
    assert got.count() == spark.read.parquet(f"{SF}/documents.parquet").count()
