import numpy as np

from nested_boxes.operators import knn as K
from nested_boxes.plans import catalog, extra
from nested_boxes.sources import features as S

SF = "/root/testdata/sf0.001"


def test_hulls_are_groups_of_their_own_with_the_counters_of_single_searches(spark):
    frame = catalog.QUERIES["weighted_cost"](spark, SF)
    plan = frame._jdf.queryExecution().analyzed().toString()
    assert "FlatMapGroupsInPandas [bucket" in plan and "hull" in plan.split("FlatMapGroupsInPandas", 1)[1].split("\n", 1)[0]
    got = {r.hull: r for r in frame.collect()}
    data = S.char_vectors(spark, SF).toPandas().sort_values("vec_id")
    x, ids = K.matrix(data["vec"]), data["vec_id"].to_numpy(np.int64)
    for name, build in (("axis", extra._SINGLE), ("rotated", extra.VARIANTS["rotated_hull"])):
        tree = build(x, ids)
        costs = [tree.search(q, 5)[2] for q in x[ids % 100 == 0]]
        assert got[name].n_queries == len(costs)
        np.testing.assert_allclose((got[name].avg_calc, got[name].avg_dim_ops), (np.mean([c.n_calc for c in costs]), np.mean([c.n_dim_ops for c in costs])), rtol=1e-9)
