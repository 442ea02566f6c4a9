from worldjoin.operators import synth


def test_wide_collection_has_over_100_percent_duplicates(spark):
    """Half of the customers have copies, as the blueprint's collection of up to 21 instances an entity."""
    sizes = synth.duplicates(spark, "/root/testdata/sf0.01", synth.WIDE).groupBy("truth_id").count()
    row = sizes.selectExpr("100.0 * (sum(count) - count(*)) / count(*) AS dup", "100.0 * count_if(count > 1) / count(*) AS copied", "max(count) AS most").first()
    assert row.dup > 100 and 45 < row.copied < 55 and row.most == 21
