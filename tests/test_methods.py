"""Closed forms, properties and planted truth of the methods."""

import numpy as np
import pytest

from knobwise.operators import factor, gp, kmeans, lasso, linalg
from knobwise.operators.baselines import coordinate_tuner, iterate_advisor, latin_hypercube_array
from knobwise.operators.encode import decode, poly2_matrix, poly2_names
from knobwise.plans.schedule import FixedKnobs, IncrementalKnobs
from knobwise.plans.knowledge import Knowledge, PastWorkload
from knobwise.plans.session import past_trials, simulate
from knobwise.targets.surface import METRICS, Surface


def _regression(seed=0, n=400, p=6):
    rng = np.random.default_rng(seed)
    x = rng.normal(size=(n, p))
    x = (x - x.mean(0)) / x.std(0)
    y = x @ np.array([2.0, -1.0, 0.5, 0, 0, 0][:p]) + rng.normal(size=n) * 0.3
    y = (y - y.mean()) / y.std()
    return x.T @ x / n, x.T @ y / n, n


def test_lasso_meets_the_optimality_conditions():
    xx, xy, _ = _regression()
    for lam in (0.01, 0.1, 0.3):
        w = lasso.lasso(xx, xy, lam)
        grad = xy - xx @ w
        assert np.abs(grad).max() <= lam + 1e-7
        assert np.allclose(grad[w != 0], lam * np.sign(w[w != 0]), atol=1e-7)


def test_lasso_of_an_orthonormal_design_is_soft_thresholding():
    xy = np.array([0.5, -0.2, 0.05])
    assert np.allclose(lasso.lasso(np.eye(3), xy, 0.1), [0.4, -0.1, 0.0])


def test_lasso_path_starts_at_zero_and_ends_near_least_squares():
    xx, xy, n = _regression()
    penalties, w = lasso.lasso_path(xx, xy, 60, 1e-5)
    assert not w[0].any() and penalties[0] == pytest.approx(lasso.lambda_max(xy))
    assert np.allclose(w[-1], linalg.ols(xx, xy, n)[0], atol=1e-4)


def test_exact_path_agrees_with_the_grid_on_the_order_of_entry():
    xx, xy, _ = _regression()
    _, w = lasso.lasso_path(xx, xy, 400, 1e-3)
    first = {j: int(np.flatnonzero(w[:, j])[0]) for j in range(3)}
    knots = [j for _, j, _ in lasso.lars_path(xx, xy)][:3]
    assert knots == sorted(first, key=first.get)


def test_moments_merge_to_those_of_the_union():
    rng = np.random.default_rng(1)
    a, b = rng.normal(size=(50, 3)) + 1e6, rng.normal(size=(70, 3)) + 1e6
    of = lambda x: linalg.Moments(["a", "b", "c"], len(x), x.mean(0), (x - x.mean(0)).T @ (x - x.mean(0)))
    both = of(a).merge(of(b))
    assert np.allclose(both.correlation(), np.corrcoef(np.vstack([a, b]).T), atol=1e-8)


def test_second_degree_features_skip_degenerate_products():
    names = poly2_names(["x", "c=1", "c=2"])
    assert names == ["x", "c=1", "c=2", "x^2", "x*c=1", "x*c=2"]
    m = poly2_matrix(np.array([[2.0, 1.0, 0.0]]), ["x", "c=1", "c=2"])
    assert m.tolist() == [[2, 1, 0, 4, 2, 0]]
    assert decode({"c=1": 0.2, "c=2": 0.2}, {"c": ["1", "2"]}) == {"c": "1"}


@pytest.mark.parametrize("method", ["em", "paf"])
def test_factor_analysis_reproduces_planted_correlations(method):
    load = np.array([[0.9, 0], [0.8, 0], [0.7, 0.1], [0, 0.8], [0.1, 0.7], [0, 0.6]])
    corr = load @ load.T
    np.fill_diagonal(corr, 1)
    got, unique = factor.factor_analysis(corr, 2, method)
    off = ~np.eye(6, dtype=bool)
    assert np.allclose((got @ got.T)[off], corr[off], atol=1e-3)
    assert np.allclose((got**2).sum(1) + unique, 1, atol=1e-3)
    v = (got**2).sum(0)
    assert v[0] >= v[1]


def test_number_of_clusters_by_all_rules_within_two():
    rng = np.random.default_rng(0)
    x = np.vstack([rng.normal(c, 0.05, size=(8, 3)) for c in np.eye(3) * 2])
    ks = {r: kmeans.choose_k(x, 8, r) for r in ("distortion", "silhouette", "elbow", "gap")}
    assert ks["distortion"] == 3 and max(ks.values()) - min(ks.values()) <= 2


def test_kmeans_inertia_falls_with_rounds_and_clusters():
    x = np.random.default_rng(3).normal(size=(60, 2))
    assert kmeans.fit_kmeans(x, 4)[2] <= kmeans.fit_kmeans(x, 3)[2] <= kmeans.fit_kmeans(x, 2)[2]
    c = kmeans.seed_centres(x, 3)
    assert kmeans.fit_kmeans(x, 3, centres=c, iters=5)[2] <= kmeans.fit_kmeans(x, 3, centres=c, iters=1)[2] + 1e-12


def test_process_interpolates_without_noise_and_variance_falls_at_points():
    x = np.array([[0.1], [0.5], [0.9]])
    y = np.array([1.0, -1.0, 0.5])
    post = gp.Posterior(x, y, np.full(3, 1e-8), 0.3)
    mean, sd = post.predict(x)
    assert np.allclose(mean, y, atol=1e-4) and (sd < 1e-3).all()
    more = gp.Posterior(np.vstack([x, [[0.3]]]), np.append(y, 0.0), np.full(4, 1e-8), 0.3)
    z = np.linspace(0, 1, 21)[:, None]
    assert (more.predict(z)[1] <= post.predict(z)[1] + 1e-6).all()


def test_process_gradients_match_differences():
    rng = np.random.default_rng(0)
    post = gp.Posterior(rng.random((12, 3)), rng.normal(size=12), np.full(12, 0.1), 0.4)
    z, h = rng.random((5, 3)), 1e-6
    _, _, dm, ds = post.gradient(z)
    for k in range(3):
        e = np.eye(3)[k] * h
        up, down = post.predict(z + e), post.predict(z - e)
        assert np.allclose((up[0] - down[0]) / (2 * h), dm[:, k], atol=1e-4)
        assert np.allclose((up[1] - down[1]) / (2 * h), ds[:, k], atol=1e-4)


def test_expected_improvement_matches_simulation_and_vanishes_without_doubt():
    draws = np.random.default_rng(0).normal(0.3, 0.5, 400_000)
    assert gp.ei_numpy(np.array([0.3]), np.array([0.5]), 0.2)[0] == pytest.approx(np.maximum(0.2 - draws, 0).mean(), abs=2e-3)
    assert gp.ei_numpy(np.array([0.3]), np.array([0.0]), 0.2)[0] == 0


def test_search_climbs_to_the_best_of_a_grid():
    rng = np.random.default_rng(2)
    x = rng.random((25, 2))
    y = ((x - 0.6) ** 2).sum(1)
    post = gp.Posterior(x, (y - y.mean()) / y.std(), np.full(25, 0.05), 0.5)
    best = float(((y - y.mean()) / y.std()).min())
    start = rng.random((40, 2))
    _, value, used = gp.ascend(post, best, start, 100)
    g = np.stack(np.meshgrid(np.linspace(0, 1, 41), np.linspace(0, 1, 41)), -1).reshape(-1, 2)
    assert (value >= gp.ei_numpy(*post.predict(start), best) - 1e-12).all() and (used <= 100).all()
    assert value.max() >= gp.ei_numpy(*post.predict(g), best).max() - 1e-3


def test_latin_hypercube_has_one_point_per_stratum():
    x = latin_hypercube_array(10, 4, 1)
    assert all(sorted(np.floor(x[:, k] * 10).astype(int).tolist()) == list(range(10)) for k in range(4))


def test_schedules():
    s = IncrementalKnobs()
    assert [s.at(m) for m in (0, 59, 60, 125, 600)] == [4, 4, 6, 8, 24]
    assert FixedKnobs(8).at(1000) == 8


def test_history_beats_a_cold_start_and_a_wrong_match_does_not():
    end = {m: np.mean([simulate(m, 0.62, s, 16)["best"].iloc[-1] for s in (1, 2, 3)]) for m in ("history", "cold_start", "static_wrong")}
    early = {m: np.mean([simulate(m, 0.62, s, 6)["best"].iloc[-1] for s in (1, 2, 3)]) for m in ("history", "cold_start")}
    assert early["history"] < early["cold_start"] and end["history"] <= end["cold_start"] and end["history"] < end["static_wrong"]


def test_other_ways_to_tune_end():
    t = Surface(0.62)
    path = coordinate_tuner(t.clean, t.default, 30)
    assert len(path) == 30 and path[-1] < path[0] and all(b <= a for a, b in zip(path, path[1:], strict=False))
    settings, rounds = iterate_advisor({"mem": 0.2, "log": 0.2, "disc": 0.5, "tax": 0.2}, lambda s: {"pages_read": 1000 * (1.2 - s["mem"])})
    assert settings["mem"] > 0.6 and rounds < 20


def test_recommendation_learns_from_every_trial(monkeypatch):
    rng = np.random.default_rng(1)
    x = rng.random((1400, 2))
    x[700:1000] = x[400:700]  # repeats
    tried = np.arange(1400) < 700
    y = 10 + x.sum(axis=1) + rng.normal(0, 0.1, 1400)
    y[0] = 1.0  # the best trial of the session is its oldest
    held, climb = {}, gp.ascend
    monkeypatch.setattr(gp, "ascend", lambda model, best, starts, *a: held.update(model=model, best=best, starts=starts) or climb(model, best, starts, *a))
    gp.recommend(x, y, tried, 3)
    z = (y - y.mean()) / y.std()
    whole = gp.Posterior(x, z, gp.noise_vector(tried))
    at = rng.random((20, 2))
    assert held["best"] == pytest.approx(z[0]) and np.array_equal(held["starts"][0], x[0])
    assert np.allclose(held["model"].predict(at), whole.predict(at), atol=1e-5)


def test_matern_gradients_match_differences():
    rng = np.random.default_rng(0)
    post = gp.Posterior(rng.random((12, 3)), rng.normal(size=12), np.full(12, 0.1), 0.4, kind="matern")
    z, h = rng.random((5, 3)), 1e-6
    _, _, dm, ds = post.gradient(z)
    for k in range(3):
        e = np.eye(3)[k] * h
        up, down = post.predict(z + e), post.predict(z - e)
        assert np.allclose((up[0] - down[0]) / (2 * h), dm[:, k], atol=1e-4) and np.allclose((up[1] - down[1]) / (2 * h), ds[:, k], atol=1e-4)


def test_knowledge_prunes_ranks_and_maps_by_metrics():
    target = Surface(0.62, load=1.2)
    loads = {0.62: 1.2, 0.32: 1.0, 0.46: 1.6, 0.78: 0.8}
    past = [past_trials(o, 200, target, int(100 * o), g) for o, g in loads.items()]
    known = Knowledge(past, target.names)
    groups = [("pages_read", "bytes_read", "read_wait"), ("log_flush", "log_wait"), ("rows_sorted", "cpu_ms")]
    names = {METRICS[i] for i in known.kept}
    assert "const_m" not in names and all(len(names & set(g)) == 1 for g in groups)
    assert {target.names[i] for i in known.order[:2]} == {"mem", "log"} and set(known.order) == set(range(5))
    rng = np.random.default_rng(5)
    right, shuffled = 0, 0
    mixed = Knowledge([PastWorkload(w.name, w.x, rng.permutation(w.metrics), w.y) for w in past], target.names)
    for s in range(12):
        x = rng.random((10, 5))
        seen = np.array([target.metrics(v, 1000 * s + i) for i, v in enumerate(x)])
        right += known.match(x, seen).name == "0.62/1.20"
        shuffled += mixed.match(x, seen).name == "0.62/1.20"
    assert right >= 10 and shuffled < right
    assert known.match(np.zeros((0, 5)), np.zeros((0, 10))).name == min(w.name for w in past)


def test_a_mapped_session_finds_its_workload():
    out = simulate("dynamic", 0.62, 1, 10)
    assert (out["mapped"].iloc[3:] == "0.62/1.00").mean() >= 0.7
    assert out["best"].iloc[-1] < simulate("static_wrong", 0.62, 1, 10)["best"].iloc[-1] + 0.05
