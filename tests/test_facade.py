"""The facade end to end, and the address source."""

import pytest

from geosig.facade import Config, SignificanceEngine
from geosig.sources import adapters
from geosig.sources.geocoder import AddressSource


def test_engine(spark, sf):
    engine = SignificanceEngine(spark, Config(samples=3))
    stays = engine.stays(adapters.tracks(spark, sf)).persist()
    where = engine.locations(stays, adapters.gazetteer(spark, sf)).persist()
    hist = engine.histories(stays, where).persist()
    best = engine.rank(hist, "two_layer", k=5).collect()
    assert len(best) == 5 and best[0]["score"] >= best[4]["score"] > 0
    assert engine.rank(hist, k=3).count() == 3  # coordinates come from the histories
    with pytest.raises(ValueError, match="coordinates"):
        engine.rank(hist.drop("x", "y"))
    engine.publish(histories=hist)
    assert spark.sql("select count(*) from gs_histories").first()[0] == hist.count()


def test_address_source(spark, tmp_path):
    (tmp_path / "a.csv").write_text("addr_id,x,y,address,sem\n" + "".join(f"{i},{i}.5,2,a{i},shop\n" for i in range(7)))
    spark.dataSource.register(AddressSource)
    rows = spark.read.format("gs_addresses").option("path", str(tmp_path / "a.csv")).option("parts", "3").load().collect()
    assert sorted(r["addr_id"] for r in rows) == list(range(7)) and {r["sem"] for r in rows} == {"shop"}
