import pytest
from pyspark.sql import functions as F

from netknn import catalog
from netknn.operators import mixture as mx

SF = "/root/testdata/sf0.01"


class Seen(Exception):
    pass


@pytest.mark.parametrize("name", ["mix_families", "mix_chosen_k_split", "mix_recovery", "mix_chosen_k_whole"])
def test_fits_on_every_checkin(spark, monkeypatch, name):
    def seen(points, *args, **options):
        raise Seen(points.count())

    monkeypatch.setattr(mx, "choose_k", seen)
    monkeypatch.setattr(mx, "choose_family", seen)
    with pytest.raises(Seen) as found:
        catalog.QUERIES[name](spark, SF)
    assert found.value.args[0] == spark.read.parquet(f"{SF}/events.parquet").count() > 8523


def test_sample_covers_the_whole_table(spark):
    points = spark.range(20_000).select(F.col("id").alias("event_id"), F.lit(0.0).alias("x"), F.lit(0.0).alias("y"))
    sample = mx.checkins_sample(points, 2000)
    late = sample.where("event_id >= 10000").count()
    assert sample.count() == 2000 and 900 < late < 1100
    assert mx.checkins_sample(points.repartition(7), 2000).exceptAll(sample).count() == 0
