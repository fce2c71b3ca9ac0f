from nested_boxes.plans import relations, workloads


def rows(**curves):
    return [{"method": m, "dataset": "planted", "x_value": float(x), "avg_calc": float(c), "recall": 1.0, "n": 10} for m, own in curves.items() for x, c in enumerate(own)]


def test_helpers():
    r = rows(box_tree=[1, 2, 3], scan=[9, 9, 9], pivot=[0.5, 4, 5])
    assert relations.curve(r, "box_tree") == [1, 2, 3]
    assert relations.rise(r, "box_tree") == 3
    assert not relations.lowest(r)
    assert relations.lowest(r, besides=("pivot",))
    assert relations.falling([3, 2, 2])
    assert not relations.falling([1, 2])
    assert relations.shares([{"n_used": 5, "share": 0.4, "x_value": 2.0}, {"n_used": 5, "share": 0.6, "x_value": 1.0}], 5) == [0.6, 0.4]


def test_every_relation_names_a_workload_and_can_fail():
    assert {name for name, _, _ in relations.RELATIONS} <= set(workloads.WORKLOADS)
    assert relations.verdicts("w07_dims", rows(box_tree=[1, 1], scan=[9, 9], rect_tree=[5, 9], pca_rect_tree=[5, 9], cutoff_rect_tree=[5, 9], pivot=[2, 2])) == [("box tree lowest", True), ("box tree rises least (within half from the least to the most dimensions)", True), ("pivots do not rise", True), ("the scan is constant", True)]
    assert not any(ok for _, ok in relations.verdicts("w05_size_histograms", rows(box_tree=[9, 9], scan=[5, 5], pca_rect_tree=[3, 3], local_reduction=[2, 2])))
