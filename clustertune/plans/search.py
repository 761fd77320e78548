"""Configuration drivers: reuse plans, uniform search, hill climbing, the two-phase surface, lanes and studies."""

from __future__ import annotations

import time
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass

import numpy as np
from pyspark import inheritable_thread_target
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from clustertune.operators import centers as C
from clustertune.operators import kernels
from clustertune.plans.local import ABLATIONS, FAST, NONE, PAPER, Artifact, LocalData, Policy, by_clusters, classification_error, hashed, internal_metrics, merged_pairs, pair_blocks, run_trial
from clustertune.plans.scaled import Config, SparkTrials, trials  # noqa: F401

Trials = LocalData | SparkTrials


def feature_sets(most: int, least: int = 2, step: int = 1) -> list[int]:
    """Sizes of the nested prefixes ``least, least + step, ...``; the largest is always one of them."""
    out = list(range(least, most + 1, step)) or [most]
    return out if out[-1] == most else [*out, most]


def cluster_counts(count: int, least: int = 20, step: int = 10) -> list[int]:
    return [least + i * step for i in range(count)]


def reuse_plan(ds: list[int], ks: list[int], order: str = "desc") -> list[dict]:
    """Each config with its source: the next larger k of the same d, else the largest k of the next larger d."""
    ds, ks = sorted(ds, reverse=order == "desc"), sorted(ks, reverse=order == "desc")
    out = []
    for i, d in enumerate(ds):
        for j, k in enumerate(ks):
            src = (d, ks[j - 1]) if j else ((ds[i - 1], k) if i else None)
            out.append({"d": d, "k": k, "src_d": src and src[0], "src_k": src and src[1], "reuse_kind": "none" if src is None else "k" if src[0] == d else "features"})
    return out


def pick_source(done: dict[Config, list[Artifact]], cfg: Config, steps: tuple[int, int] = (1, 10)) -> list[Artifact] | None:
    """The finished config nearest in steps; feature supersets first, then the smaller gap in k."""
    if not done:
        return None
    d, k = cfg
    best = min(done, key=lambda c: (c[0] < d, abs(c[0] - d) / steps[0] + abs(c[1] - k) / steps[1], abs(c[1] - k), c))
    return done[best]


def run_config(data: Trials, cfg: Config, policy: Policy, source: list[Artifact] | None, seed: int = 42, max_iter: int = 100, ahead: list[Config] = ()) -> list[Artifact]:
    """All folds of a config. Start centres come from an earlier fold, the filter's state from the source's same fold.
    ``ahead``: configs that may have this one as their source; a scan of a distributed trial also begins those."""
    if isinstance(data, SparkTrials):
        return data.run_config(cfg, policy, source, seed, max_iter, ahead)
    out: list[Artifact] = []
    for f in range(data.folds):
        sibling = None if not out else out[0] if policy.centers_cv == "star" else out[-1]
        out.append(run_trial(data, *cfg, f, policy, source[f] if source else None, sibling, seed, max_iter))
    return out


def summary(arts: list[Artifact]) -> dict:
    """A config's costs summed over its folds, and its error averaged."""
    keys = ("iters", "evals_first", "evals_later", "evals_overhead", "evals_state", "skipped", "full_first", "first_seconds", "seconds")
    return {"d": arts[0].d, "k": arts[0].k, **{x: sum(a.log[x] for a in arts) for x in keys}, "error": float(np.mean([a.log["error"] for a in arts]))}


def uniform_search(data: Trials, ds: list[int], ks: list[int], policy: Policy = NONE, seed: int = 42, max_iter: int = 100, done: set[Config] = frozenset()) -> list[dict]:
    """Every config, from the largest d and k down; ``done``: configs to leave out on resuming."""
    kept: dict[Config, list[Artifact]] = {}
    log = []
    plan = reuse_plan(ds, ks)
    alone_k = policy.filter_fs and not policy.filter_k or policy.centers_fs and not policy.centers_k
    for row in plan:
        cfg = (row["d"], row["k"])
        if cfg in done:
            continue
        src = kept.get((row["src_d"], row["src_k"]))
        if policy.filter_fs and not policy.filter_k and row["reuse_kind"] == "k":
            src = next((kept[c] for c in kept if c[1] == cfg[1] and c[0] > cfg[0]), None)
        if policy.centers_fs and not policy.centers_k and row["reuse_kind"] == "k":
            src = next((kept[c] for c in kept if c[1] == cfg[1] and c[0] > cfg[0]), None)
        coming = [(r["d"], r["k"]) for r in plan if (r["src_d"], r["src_k"]) == cfg or (alone_k and r["k"] == cfg[1] and r["d"] < cfg[0])]
        arts = run_config(data, cfg, policy, src, seed, max_iter, [c for c in coming if c not in done])
        kept[cfg] = arts
        log.append(summary(arts) | {"policy": policy.name, "reuse_kind": row["reuse_kind"] if src else "none"})
        for c in [c for c in kept if c[0] > min(x for x in ds if x > cfg[0])] if cfg[0] < max(ds) else []:
            kept.pop(c)  # only this feature set and the next larger one are sources
    return log


def score(error: float, k: int, threshold: float) -> tuple:
    """Feasible configs by small k, then accuracy; others by accuracy, then small k."""
    acc = 1 - error
    return (1, -k, acc) if acc >= threshold else (0, acc, -k)


def objective(rows: list[dict], threshold: float) -> dict:
    return max(rows, key=lambda r: (*score(r["error"], r["k"], threshold), -r["d"]))


def hill_climb(data: Trials, ds: list[int], ks: list[int], threshold: float, policy: Policy = NONE, seed: int = 1, max_configs: int = 200, max_iter: int = 100) -> tuple[dict, list[dict]]:
    """Stochastic hill climbing on the lattice; restarts at an untested config; stops at the budget or when all are tested."""
    grid = [(d, k) for d in ds for k in ks]
    step, done, trace = (max(1, ds[1] - ds[0]) if len(ds) > 1 else 1, max(1, ks[1] - ks[0]) if len(ks) > 1 else 1), {}, []
    rank = lambda c, s: (int(hashed(np.array([c[0] * 100_003 + c[1] * 17 + s * 7_001]), seed)[0]), c)

    def test(cfg, moved):
        src = pick_source(done, cfg, step)
        beside = [c for c in grid if c not in done and c != cfg and abs(ds.index(c[0]) - ds.index(cfg[0])) + abs(ks.index(c[1]) - ks.index(cfg[1])) == 1]
        arts = run_config(data, cfg, policy, src, max_iter=max_iter, ahead=beside)
        done[cfg] = arts
        row = summary(arts) | {"policy": policy.name, "step": len(trace), "moved": moved}
        trace.append(row)
        return row

    here = min(grid, key=lambda c: rank(c, 0))
    best_here = test(here, True)
    while len(trace) < min(max_configs, len(grid)):
        i, j = ds.index(here[0]), ks.index(here[1])
        near = [(ds[a], ks[b]) for a, b in ((i - 1, j), (i + 1, j), (i, j - 1), (i, j + 1)) if 0 <= a < len(ds) and 0 <= b < len(ks)]
        near = sorted((c for c in near if c not in done), key=lambda c: rank(c, len(trace)))
        if not near:
            here = min((c for c in grid if c not in done), key=lambda c: rank(c, len(trace)))
            best_here = test(here, True)
            continue
        row = test(near[0], False)
        if score(row["error"], row["k"], threshold) > score(best_here["error"], best_here["k"], threshold):
            here, best_here = near[0], row
            row["moved"] = True
    return objective(trace, threshold), trace


def random_search(data: Trials, ds: list[int], ks: list[int], threshold: float, policy: Policy = NONE, seed: int = 1, max_configs: int = 200, max_iter: int = 100) -> tuple[dict, list[dict]]:
    """Configs in hashed order, each reusing the nearest one tested; another driver over the same trials."""
    step = (max(1, ds[1] - ds[0]) if len(ds) > 1 else 1, max(1, ks[1] - ks[0]) if len(ks) > 1 else 1)
    done, trace = {}, []
    for cfg in sorted(((d, k) for d in ds for k in ks), key=lambda c: (int(hashed(np.array([c[0] * 100_003 + c[1] * 17]), seed)[0]), c))[:max_configs]:
        arts = run_config(data, cfg, policy, pick_source(done, cfg, step), max_iter=max_iter)
        done[cfg] = arts
        trace.append(summary(arts) | {"policy": policy.name, "step": len(trace), "moved": True})
    return objective(trace, threshold), trace


def response_cost(d, k):
    """Multiplications that classifying one point takes; of numbers or columns."""
    return d * k


TRIAL_LOG = "policy string, d int, k int, iters long, evals_first long, evals_later long, evals_overhead long, evals_state long, skipped long, full_first long, first_seconds double, seconds double, error double"


def append_log(spark: SparkSession, path: str, log: list[dict]) -> None:
    """Appends finished configs to a Parquet trial log."""
    names = [c.split()[0] for c in TRIAL_LOG.split(", ")]
    spark.createDataFrame([tuple(r[n] for n in names) for r in log], TRIAL_LOG).coalesce(1).write.mode("append").parquet(path)


def resume(spark: SparkSession, path: str, data: Trials, ds: list[int], ks: list[int], policy: Policy = NONE, seed: int = 42, max_iter: int = 100) -> list[dict]:
    """A uniform search that leaves out the configs that the trial log at ``path`` has for this policy, and logs each
    feature set as it ends, so that a search that was cut off goes on where it stood."""
    try:
        known = spark.read.schema(TRIAL_LOG).parquet(path).where(F.col("policy") == policy.name)
        old = [r.asDict() for r in known.collect()]  # a row per config
    except AnalysisException:  # no log yet
        old = []
    done, out = {(r["d"], r["k"]) for r in old}, list(old)
    for d in sorted(ds, reverse=True):
        new = uniform_search(data, [d], ks, policy, seed, max_iter, done)
        if new:
            append_log(spark, path, new)
            out += new
    return out


def elbow(ks: list[int], errors: list[float], method: str = "chord") -> int:
    """Index of the curve's elbow: farthest from the chord of its ends, most curved, or last steep step."""
    x = (np.array(ks, float) - ks[0]) / max(ks[-1] - ks[0], 1e-12)
    e = np.array(errors, float)
    y = (e - e.min()) / max(e.max() - e.min(), 1e-12)
    if len(ks) < 3:
        return 0
    if method == "curvature":
        return 1 + int(np.argmax(y[:-2] - 2 * y[1:-1] + y[2:]))
    if method == "slope":
        steep = np.flatnonzero(-(np.diff(y)) / np.maximum(np.diff(x), 1e-12) > 1.0)
        return int(steep.max() + 1) if len(steep) else 0
    line = y[0] + (y[-1] - y[0]) * x
    return int(np.argmax(np.abs(y - line)))


def interpolate(ks: list[int], at: dict[int, float], how: str = "linear") -> list[float]:
    """Errors at all ``ks`` from those measured; ``monotone`` is a monotone cubic."""
    xs = np.array(sorted(at), float)
    ys = np.array([at[int(x)] for x in xs])
    if how == "linear" or len(xs) < 3:
        return np.interp(ks, xs, ys).tolist()
    h, s = np.diff(xs), np.diff(ys) / np.diff(xs)
    m = np.concatenate([[s[0]], [0.0 if a * b <= 0 else 3 * (p + q) / ((2 * q + p) / a + (q + 2 * p) / b) for a, b, p, q in zip(s, s[1:], h, h[1:])], [s[-1]]])
    out = []
    for k in ks:
        i = int(np.clip(np.searchsorted(xs, k, side="right") - 1, 0, len(h) - 1))
        t = (k - xs[i]) / h[i]
        out.append(float((1 + 2 * t) * (1 - t) ** 2 * ys[i] + t * (1 - t) ** 2 * h[i] * m[i] + t * t * (3 - 2 * t) * ys[i + 1] + t * t * (t - 1) * h[i] * m[i + 1]))
    return out


def select_ks(ks: list[int], errors: list[float], tol: float = 0.005, budget: int | None = None, method: str = "chord") -> list[int]:
    """The k to measure: ends, the elbow and its neighbours, then always the worst interpolated one, until ``tol`` or ``budget``."""
    e = elbow(ks, errors, method)
    chosen = {0, len(ks) - 1} | {i for i in (e - 1, e, e + 1) if 0 <= i < len(ks)}
    while len(chosen) < (budget or len(ks)):
        gap = np.abs(np.array(interpolate(ks, {ks[i]: errors[i] for i in chosen})) - np.array(errors))
        if gap.max() <= tol:
            break
        chosen.add(int(gap.argmax()))
    return [ks[i] for i in sorted(chosen)]


def k_saving(selected: int, sampled: int) -> float:
    return 1 - selected / sampled


def one_step_curve(data: LocalData, d: int, ks: list[int], seed_centers: np.ndarray) -> list[dict]:
    """Phase 1 of one d: all k from one scan of the first fold, centres by shrinking, no update."""
    fold, x = 0, data.x[:, :d]
    train, test = np.flatnonzero(data.fold != fold), np.flatnonzero(data.fold == fold)
    c, prev, old, out = seed_centers[:, :d], None, None, []
    for k in sorted(ks, reverse=True):
        c = C.shrink_centers(c, k) if k < len(c) else c
        if prev is None:
            cid, dist = kernels.nearest(x, c)
            evals = len(x) * len(c)
        else:
            cid, dist, e, _ = kernels.filtered(x, prev[0], prev[1], kernels.center_distances(old, c), c)
            evals = int(e.sum())
        prev, old = (cid, dist), c
        out.append({"d": d, "k": k, "error": classification_error(cid, data.label, train, test, len(c)), "evals": evals, "source": "estimated"})
    return out[::-1]


def two_phase(data: Trials, ds: list[int], ks: list[int], policy: Policy = PAPER, tol: float = 0.005, seed: int = 42, max_iter: int = 100, how: str = "linear") -> tuple[list[dict], dict]:
    """The error surface by a cheap sketch, full trials where its shape is critical, and interpolation elsewhere."""
    began = time.perf_counter()
    surface, log, selected = [], [], 0
    ks = sorted(ks)
    down = sorted(ds, reverse=True)
    if isinstance(data, SparkTrials):
        seed_trial = data.seed_trial((max(ds), max(ks)), policy, seed, max_iter)
        sketches = data.one_step_curves(down, ks, seed_trial.centers)
    else:
        seed_trial = run_trial(data, max(ds), max(ks), 0, policy, seed=seed, max_iter=max_iter)
        sketches = {d: one_step_curve(data, d, ks, seed_trial.centers) for d in down}
    sketch_evals, above = 0, None
    for d in down:
        sketch = sketches[d]
        sketch_evals += sum(r["evals"] for r in sketch)
        chosen = select_ks(ks, [r["error"] for r in sketch], tol)
        selected += len(chosen)
        measured, source, first = {}, above, None
        for k in sorted(chosen, reverse=True):
            coming = [(d, max(x for x in chosen if x < k))] if k > min(chosen) else []
            coming += [(x, k) for x in down[down.index(d) + 1 : down.index(d) + 2]] if k == max(ks) else []
            arts = run_config(data, (d, k), policy, source, seed, max_iter, coming)
            first = first or arts
            source = arts
            row = summary(arts)
            log.append(row | {"policy": policy.name})
            measured[k] = row["error"]
        above = first
        for k, e in zip(ks, interpolate(ks, measured, how)):
            surface.append({"d": d, "k": k, "error": e, "source": "measured" if k in measured else "interpolated"})
    total = {"k_saving": k_saving(selected, len(ds) * len(ks)), "evals": sketch_evals + sum(r["evals_first"] + r["evals_later"] + r["evals_overhead"] + r["evals_state"] for r in log) + seed_trial.log["evals_first"] + seed_trial.log["evals_later"], "seconds": time.perf_counter() - began, "configs": len(log)}
    return surface, total


def surface_gap(a: list[dict], b: list[dict]) -> dict:
    """Largest and mean absolute gap of two surfaces on their common configs."""
    other = {(r["d"], r["k"]): r["error"] for r in b}
    gaps = [abs(r["error"] - other[r["d"], r["k"]]) for r in a if (r["d"], r["k"]) in other]
    return {"max": max(gaps, default=0.0), "mean": float(np.mean(gaps)) if gaps else 0.0}


def lanes(ds: list[int], ks: list[int], n: int) -> list[dict]:
    """Lane of each config: feature sets dealt in turn; with more lanes than sets, their k too."""
    ds, ks, out = sorted(ds), sorted(ks, reverse=True), []
    for i, d in enumerate(ds):
        own = 1 if n <= len(ds) else n // len(ds) + (i < n % len(ds))
        for j, k in enumerate(ks):
            out.append({"d": d, "k": k, "lane": i % n if n <= len(ds) else i + len(ds) * (j % own)})
    return out


def schedule(ds: list[int], ks: list[int], n: int, keep_features: bool = True) -> list[dict]:
    """Lanes with each config's source inside its lane and its wave (length of its chain of sources)."""
    rows = lanes(ds, ks, n)
    wave: dict[Config, int] = {}
    last_k, last_d = {}, {}  # of a feature set and of a k, the last config of each lane: the next larger one
    for r in sorted(rows, key=lambda r: (-r["d"], -r["k"])):
        d, k = r["d"], r["k"]
        larger_k = last_k.get((d, r["lane"]))
        larger_d = last_d.get((k, r["lane"])) if keep_features else None
        last_k[d, r["lane"]], last_d[k, r["lane"]] = k, d
        src = (d, larger_k) if larger_k is not None else (larger_d, k) if larger_d is not None else None
        r |= {"src_d": src and src[0], "src_k": src and src[1], "reuse_kind": "none" if src is None else "k" if src[0] == d else "features", "wave": wave[src] + 1 if src else 0}
        wave[d, k] = r["wave"]
    return sorted(rows, key=lambda r: (r["lane"], -r["d"], -r["k"]))


def _lane(data: Trials, plan: list[dict], lane: int, policy: Policy, seed: int, max_iter: int) -> list[tuple]:
    own, kept, rows = [r for r in plan if r["lane"] == lane], {}, []
    for r in own:
        cfg = (r["d"], r["k"])
        arts = run_config(data, cfg, policy, kept.get((r["src_d"], r["src_k"])), seed, max_iter, [(x["d"], x["k"]) for x in own if (x["src_d"], x["src_k"]) == cfg])
        kept[cfg] = arts
        s = summary(arts)
        rows.append((lane, *cfg, s["iters"], s["evals_first"] + s["evals_later"], s["skipped"], s["seconds"], s["error"]))
    return rows


def run_lanes(spark: SparkSession, data: Trials, ds: list[int], ks: list[int], n: int, policy: Policy, seed: int = 42, max_iter: int = 100) -> DataFrame:
    """A parallel uniform search. Data of one process travel as one broadcast of checked size, and each lane is one task;
    of a distributed table each lane is a thread of the driver, and the lanes' scans run side by side on the cluster."""
    plan = schedule(ds, ks, n)
    names = ["lane", "d", "k", "iters", "evals", "skipped", "seconds", "error"]
    schema = "lane long, d int, k int, iters long, evals long, skipped long, seconds double, error double"
    if isinstance(data, SparkTrials):
        run_lane = inheritable_thread_target(spark)(lambda lane: _lane(data, plan, lane, policy, seed, max_iter))
        with ThreadPoolExecutor(n) as pool:
            return spark.createDataFrame([r for rows in pool.map(run_lane, range(n)) for r in rows], schema)
    shared = spark.sparkContext.broadcast(data)

    def run(batches):
        import pandas as pd

        for b in batches:
            for lane in b["lane"]:
                yield pd.DataFrame(_lane(shared.value, plan, lane, policy, seed, max_iter), columns=names)

    return spark.range(0, n, 1, n).withColumnRenamed("id", "lane").mapInPandas(run, schema)


PAIRS_A_TASK = 200_000_000


def _internal(data: Trials, arts: list[Artifact]) -> list[dict[str, float]]:
    """Internal metrics of trials with the same features on all points."""
    if isinstance(data, SparkTrials):
        return data.internal([a.centers for a in arts])
    x = data.x[:, : arts[0].d]
    return [internal_metrics(x, a.state[0], a.centers, p) for a, p in zip(arts, _all_pairs(x, arts))]


def _all_pairs(x: np.ndarray, arts: list[Artifact]) -> np.ndarray:
    """All trials' pairwise measures from one comparison of all points with all. Where that is long, blocks of rows are
    tasks over one broadcast of the points, which ``trials`` has held to LOCAL_BYTES."""
    ks = [len(a.centers) for a in arts]
    points = by_clusters(x, np.stack([a.state[0].astype(np.min_scalar_type(max(ks))) for a in arts], axis=1))
    spark, n = SparkSession.getActiveSession(), len(x)
    tasks = min(-(-n * n // PAIRS_A_TASK), -(-n // 64))
    if tasks <= 1 or spark is None:
        return pair_blocks(*points, ks)(0, n)
    step = -(-n // tasks)
    shared = spark.sparkContext.broadcast(points)

    def run(batches):
        import pyarrow as pa

        block = pair_blocks(*shared.value, ks)
        for b in batches:
            for first in b.column(0).to_pylist():
                yield pa.RecordBatch.from_arrays([pa.array([block(first, first + step).tobytes()], pa.binary())], ["m"])

    got = spark.range(0, n, step, tasks).mapInArrow(run, "m binary").toArrow().column("m").to_pylist()  # three numbers per trial and task
    shared.unpersist()
    return merged_pairs(np.frombuffer(m).reshape(len(arts), 3) for m in got)


def quality_study(data: Trials, d: int, k: int, runs: int, policy: Policy = PAPER, max_iter: int = 100) -> dict:
    """Seed-averaged metrics with centre reuse against those without, and their percent errors."""
    names, errors, ends = [], [], []
    for seed in range(runs):
        for name, p in (("with", policy), ("without", NONE)):
            source = run_config(data, (d, k + max(2, k // 4)), p, None, seed, max_iter, [(d, k)]) if name == "with" else None
            arts = run_config(data, (d, k), p, source, seed, max_iter)
            names.append(name)
            errors.append(float(np.mean([a.log["error"] for a in arts])))
            ends.append(arts[-1])
    sums: dict[str, dict[str, float]] = {"with": {}, "without": {}}
    for name, error, found in zip(names, errors, _internal(data, ends)):
        for m, v in ({"error": error} | found).items():
            sums[name][m] = sums[name].get(m, 0.0) + v / runs
    return {m: {"with": sums["with"][m], "without": w, "percent_error": 100 * (sums["with"][m] - w) / w if w else None} for m, w in sums["without"].items()}


def mpe(pairs: list[tuple[float, float]]) -> tuple[float, float, int]:
    """Mean of the signed and of the absolute percent errors (with, without), and the pairs left out for a zero base."""
    use = [100 * (a - b) / b for a, b in pairs if b]
    return (float(np.mean(use)), float(np.mean(np.abs(use))), len(pairs) - len(use)) if use else (0.0, 0.0, len(pairs))


@dataclass
class Stepwise:
    """Greedy growth or shrinkage of a feature list by a score (smaller is better)."""

    score: Callable[[list[int]], float]

    def forward(self, features: list[int], size: int) -> list[int]:
        own: list[int] = []
        while len(own) < size:
            own.append(min((f for f in features if f not in own), key=lambda f: (self.score([*own, f]), f)))
        return own

    def backward(self, features: list[int], size: int) -> list[int]:
        own = list(features)
        while len(own) > size:
            own.remove(min(own, key=lambda f: (self.score([x for x in own if x != f]), -f)))
        return own


def speedups(data: Trials, ds: list[int], ks: list[int], seed: int = 42, max_iter: int = 100) -> dict[str, dict]:
    """The ablation: each technique alone and all together against no reuse, by seconds and evaluations."""
    logs = {p.name: uniform_search(data, ds, ks, p, seed, max_iter) for p in (NONE, *ABLATIONS.values(), PAPER, FAST)}
    tot = lambda name, *keys: sum(r[x] for r in logs[name] for x in keys)
    out = {}
    for name in logs:
        out[name] = {
            "first_evals": tot("none", "evals_first") / max(1, tot(name, "evals_first", "evals_overhead")),
            "first_seconds": tot("none", "first_seconds") / max(1e-9, tot(name, "first_seconds")),
            "iterations": tot("none", "iters") / max(1, tot(name, "iters")),
            "seconds": tot("none", "seconds") / max(1e-9, tot(name, "seconds")),
            "error": float(np.mean([r["error"] for r in logs[name]])),
        }
    out["none"]["first_share"] = tot("none", "first_seconds") / max(1e-9, tot("none", "seconds"))
    return out
