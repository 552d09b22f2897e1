"""The registered model queries: rows of the right kind, and each against the others."""

from conftest import DATA

from temporal_engine.workloads import QUERIES

SF = f"{DATA}/sf0.001"


def test_models_are_registered_and_agree(spark):
    model = QUERIES["lr_fit"](spark, SF).toPandas()
    ads = set(model.ad_id)
    assert len(ads) > 1 and (model.keyword == "__bias__").sum() == len(ads)
    predicted = QUERIES["lr_predict"](spark, SF).toPandas()
    calibrated = QUERIES["lr_calibrate"](spark, SF).toPandas()
    assert len(predicted) and len(predicted) == len(calibrated) and calibrated.ctr.between(0, 1).all()
    ranked = QUERIES["lr_rank"](spark, SF).toPandas()
    assert set(predicted.event_id) <= set(ranked.profile_id) and (ranked.groupby("profile_id").size() == min(3, len(ads))).all()
    # an ad that was shown and is among the best of its profile has the prediction it is ranked by
    both = predicted.merge(ranked, left_on=["event_id", "ad_id"], right_on=["profile_id", "ad_id"])
    assert len(both) and (abs(both.prediction_x - both.prediction_y) < 1e-9).all()
    assert QUERIES["lr_fit_hopping"](spark, SF).where("re - le <> 604800000000").count() == 0
