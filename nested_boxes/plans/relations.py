"""The relations that the published experiments report, as tests on the workloads' rows."""

from __future__ import annotations

from collections.abc import Callable

Rows = list[dict]


def curve(rows: Rows, method: str, dataset: str | None = None) -> list[float]:
    """Mean calculations of a method by rising x."""
    own = [r for r in rows if r["method"] == method and dataset in (None, r["dataset"])]
    return [r["avg_calc"] for r in sorted(own, key=lambda r: r["x_value"])]


def lowest(rows: Rows, method: str = "box_tree", besides: tuple[str, ...] = ()) -> bool:
    """Whether a method costs least at every x."""
    own = curve(rows, method)
    others = {r["method"] for r in rows} - {method, *besides}
    return all(a <= b for o in others for a, b in zip(own, curve(rows, o), strict=True))


def rise(rows: Rows, method: str) -> float:
    c = curve(rows, method)
    return c[-1] / c[0]


def shares(rows: Rows, n_used: int) -> list[float]:
    return [r["share"] for r in sorted((r for r in rows if r["n_used"] == n_used), key=lambda r: r["x_value"])]


def falling(values: list[float]) -> bool:
    return all(a >= b - 1e-9 for a, b in zip(values, values[1:], strict=False))


#: (workload, what is reported, test on its rows)
RELATIONS: list[tuple[str, str, Callable[[Rows], bool]]] = [
    ("w00_default", "every method finds what the scan finds", lambda r: all(x["recall"] == 1.0 for x in r)),
    ("w01_trial_effect", "with trial and score below the best build without, at every dimensionality", lambda r: all(a < b for a, b in zip(curve(r, "on"), curve(r, "off_best"), strict=True))),
    ("w02a_clusterers_by_size", "medoid clusterer cheaper than dense boxes", lambda r: lowest(r, "medoid")),
    ("w02b_clusterers_by_dims", "medoid clusterer cheaper than dense boxes", lambda r: lowest(r, "medoid")),
    ("w02b_clusterers_by_dims", "medoid clusterer rises less with dimensions", lambda r: rise(r, "medoid") < rise(r, "dense_box")),
    ("w03a_avg_dims", "20 and more dimensions are worse than the best value below", lambda r: min(curve(r, "box_tree")[-2:]) > min(curve(r, "box_tree")[:-2])),
    ("w03a_avg_dims", "the fewest dimensions are not the best", lambda r: curve(r, "box_tree")[0] > min(curve(r, "box_tree"))),
    ("w03b_cluster_count", "few clusters cost more than 20", lambda r: curve(r, "box_tree")[0] > curve(r, "box_tree")[3]),
    ("w04_dynamic_share", "about flat over the share of insertions (within a quarter)", lambda r: max(curve(r, "box_tree")) <= 1.25 * min(curve(r, "box_tree"))),
    ("w04_dynamic_share", "all static is cheapest", lambda r: curve(r, "box_tree")[0] == min(curve(r, "box_tree"))),
    ("w05_size_histograms", "box tree lowest", lowest),
    ("w05_size_histograms", "box tree lowest but for pivots", lambda r: lowest(r, besides=("pivot",))),
    ("w05_size_histograms", "local reduction worse than the PCA tree", lambda r: all(a > b for a, b in zip(curve(r, "local_reduction"), curve(r, "pca_rect_tree"), strict=True))),
    ("w06_size_planted", "box tree lowest", lowest),
    ("w06_size_planted", "local reduction no better than the rectangle tree", lambda r: curve(r, "local_reduction")[-1] >= curve(r, "rect_tree")[-1]),
    ("w07_dims", "box tree lowest", lowest),
    ("w07_dims", "box tree rises least (within half from the least to the most dimensions)", lambda r: rise(r, "box_tree") <= 1.5 and all(rise(r, "box_tree") <= rise(r, m) for m in ("rect_tree", "pca_rect_tree", "cutoff_rect_tree"))),
    ("w07_dims", "pivots do not rise", lambda r: rise(r, "pivot") <= 1.1),
    ("w07_dims", "the scan is constant", lambda r: len(set(curve(r, "scan"))) == 1),
    ("w08_noise", "box tree lowest", lowest),
    ("w08_noise", "some competitors converge to the scan", lambda r: sum(curve(r, m)[-1] >= 0.95 * curve(r, "scan")[-1] for m in ("rect_tree", "pca_rect_tree", "cutoff_rect_tree", "local_reduction", "pivot")) >= 2),
    ("w09_variance_depth", "more depth needs more factors", lambda r: falling(shares(r, 16))),
    ("w10_cost_depth", "box tree lowest", lowest),
    ("w10_cost_depth", "the box tree's cost rises with depth", lambda r: rise(r, "box_tree") > 1),
    ("w10_cost_depth", "rectangle trees above the scan", lambda r: all(a > b for m in ("rect_tree", "pca_rect_tree", "cutoff_rect_tree") for a, b in zip(curve(r, m), curve(r, "scan"), strict=True))),
    ("w10_cost_depth", "local reduction and pivots at the scan", lambda r: all(curve(r, m)[-1] >= 0.95 * curve(r, "scan")[-1] for m in ("local_reduction", "pivot"))),
    ("w11_variance_shift1", "more shifts need more factors", lambda r: falling(shares(r, 5))),
    ("w12_cost_shift1", "box tree lowest", lowest),
    ("w12_cost_shift1", "PCA falls behind the plain rectangle tree", lambda r: curve(r, "pca_rect_tree")[-1] > curve(r, "rect_tree")[-1]),
    ("w13_variance_shiftd", "more shifts need more factors", lambda r: falling(shares(r, 5))),
    ("w14_cost_shiftd", "box tree lowest", lowest),
    ("w14_cost_shiftd", "pivots above the scan", lambda r: curve(r, "pivot")[-1] > curve(r, "scan")[-1]),
    ("w15_planted_clusters", "box tree lowest", lowest),
    ("w15_planted_clusters", "PCA above the plain rectangle tree", lambda r: all(a > b for a, b in zip(curve(r, "pca_rect_tree"), curve(r, "rect_tree"), strict=True))),
    ("w16_k_sweep", "box tree lowest on planted clusters", lambda r: lowest([x for x in r if x["dataset"] == "planted"])),
    ("w16_k_sweep", "box tree nearly linear in k (cost at 50 below four times that at 1)", lambda r: curve(r, "box_tree", "planted")[-1] < 4 * curve(r, "box_tree", "planted")[0]),
    ("w17_isotropic", "no method beats the scan on isotropic vectors", lambda r: all(x["avg_calc"] >= x["n"] for x in r)),
    ("w18_ablations", "trial and score cheaper than a single run", lambda r: all(curve(r, "box_tree", s)[0] < curve(r, "box_tree_single_run", s)[0] for s in ("planted", "charhist"))),
    ("w18_ablations", "a hierarchy cheaper than one level", lambda r: all(curve(r, "box_tree", s)[0] < curve(r, "box_tree_flat", s)[0] for s in ("planted", "charhist"))),
    ("w18_ablations", "parked outliers searched first cost no more than searched last", lambda r: all(curve(r, "box_tree", s)[0] <= curve(r, "box_tree_park_last", s)[0] for s in ("planted", "charhist"))),
]


def verdicts(workload: str, rows: Rows) -> list[tuple[str, bool]]:
    """(relation, whether it holds) of one workload's rows."""
    return [(text, bool(test(rows))) for name, text, test in RELATIONS if name == workload]
