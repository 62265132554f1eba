"""Experiments: trials over repositories in shards that each fit one task, dealt over the cluster, with every cost in a ledger.

A repository of any size is dealt to shards of bounded size by a hash of the session. Each shard is a repository of its own with its own tree and state; every trial runs
on every shard, and the answer of a trial is the best k of its shards' answers. Costs of a trial are summed over its shards, so milliseconds are those of one
core that does all the work. With one shard this is the published setting.
"""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterator, Sequence
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..config import BoundedOptions, GeneratorParams, ProblemParams
from ..operators import topk
from ..operators.index import dictionary
from ..operators.local import LocalRepository, LocalSearch, measured
from ..operators.state import cut
from ..sources import synth
from ..sources.repositories import REPOSITORIES, unpack

#: Sessions of a shard.
SHARD = 20_000


def plain(payload: object) -> object:
    """A payload as plain Python."""
    return payload.asDict() if hasattr(payload, "asDict") else payload


def localised(spark: SparkSession, sf_dir: str, name: str, most: int = SHARD) -> LocalRepository:
    """A given repository in one process, if it has at most `most` sessions; for measurements of one process. Registered reports go by shards."""
    packed = REPOSITORIES[name].packed(spark, sf_dir)
    rows = packed.select("session_id", "payloads").limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError("too many sessions for one task; use shards")
    return LocalRepository.of([(r.session_id, [plain(p) for p in r.payloads]) for r in sorted(rows, key=lambda r: r.session_id)], REPOSITORIES[name].metric).index()


def shards(packed: DataFrame, metric, sessions: int = SHARD, least: int = 1) -> DataFrame:
    """shard, held (a pickled repository with its tree): a repository (session_id, payloads) of any size, each shard built once in the task that writes it."""
    n = packed.count()
    parts = max(least, -(-n // sessions))

    def build(table: pa.Table) -> pa.Table:
        table = table.sort_by("session_id")
        repo = LocalRepository.of(list(zip(table["session_id"].to_pylist(), table["payloads"].to_pylist(), strict=True)), metric).index()
        return pa.table({"shard": table["shard"][:1], "held": pa.array([pickle.dumps(repo)], pa.binary())})

    dealt = packed.select(F.pmod(F.xxhash64("session_id", F.lit(5)), F.lit(parts)).cast("int").alias("shard"), "session_id", "payloads")
    return cut(dealt.repartition(parts, "shard").groupBy("shard").applyInArrow(build, "shard int, held binary"))


def sharded_search(spark: SparkSession, held: DataFrame, live: DataFrame, params: ProblemParams, method: str = "bounded", options: BoundedOptions = BoundedOptions(), idle_ops: int = 0) -> DataFrame:
    """t, rank, session_id, prefix_len, score of every step of a known live session (t, payload), by any method: one job over all shards, k rows a step from each."""
    actions = [plain(r.payload) for r in live.orderBy("t").select("payload").collect()]

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for data in batch.column(0).to_pylist():
                one = LocalSearch(pickle.loads(data), params, method, options)
                rows = []
                for t, a in enumerate(actions, 1):
                    rows += [(t, s, n, float(x)) for x, s, n in one.act(a)]
                    if idle_ops and method == "bounded":
                        one.idle(idle_ops)
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), (pa.int32(), pa.int64(), pa.int32(), pa.float64()), strict=True)], names=["t", "session_id", "prefix_len", "score"]) if rows else _NO_ROWS

    return topk.take(held.select("held").mapInArrow(search, "t int, session_id bigint, prefix_len int, score double"), params.k, ["t"])


_NO_ROWS = pa.RecordBatch.from_arrays([pa.array([], k) for k in (pa.int32(), pa.int64(), pa.int32(), pa.float64())], names=["t", "session_id", "prefix_len", "score"])


@dataclass(frozen=True)
class Setting:
    """One point of a sweep: what is varied and its value, and the parameters it stands for."""

    varied: str
    value: float
    params: ProblemParams = ProblemParams()
    options: BoundedOptions = BoundedOptions()
    idle_ops: int = 10_000_000
    idle_seconds: float = 0.0
    generator: GeneratorParams | None = None


def live_prefixes(repo: LocalRepository, n: int, seed: int) -> list[tuple[int, int]]:
    """`n` random live prefixes: sessions in random order, each cut at a random length."""
    rng = np.random.default_rng(seed)
    order = rng.permutation(len(repo.ids))
    out = []
    for i in range(n):
        row = order[i % len(order)]
        out.append((int(repo.ids[row]), int(rng.integers(1, repo.lengths[row] + 1))))
    return out


def drawn_prefixes(packed: DataFrame, n: int, seed: int) -> list[tuple[int, list]]:
    """The same from a repository of any size: session and actions, the sessions first by a hash."""
    rows = packed.orderBy(F.xxhash64("session_id", F.lit(seed)), "session_id").select("session_id", "payloads").limit(n).collect()
    rng = np.random.default_rng(seed)
    return [(r.session_id, [plain(p) for p in r.payloads][: int(rng.integers(1, len(r.payloads) + 1))]) for r in rows]


#: Trials of the methods that start from scratch; the others have all.
FEWER = {"naive": 10, "matrix": 25}
RESULT = "varied string, value double, method string, trial int, t int, ops bigint, calls bigint, ms double, bytes bigint, idle_ops bigint, floor bigint, tree bigint, candidates bigint, pass_one int, pass_both int, n_candidates int, missing bigint, mean_length double, peak_mb double, answer array<struct<score:double,session_id:bigint,prefix_len:int>>"


#: The cost formula of a bounded step on what was measured: the search of the index, and for each candidate its missing vectors and the new one over a session of mean length.
MODEL = "CASE WHEN method = 'bounded' THEN tree + (n_candidates + missing) * mean_length END"


def _run(jobs: list[tuple], where: Callable, RESULT_COLUMNS: list[str]) -> pd.DataFrame:
    out = []
    done: dict[tuple, dict] = {}
    for s, method, number, session, actions in jobs:
        # only the bounded search has options and idle time, so the others are measured once for settings that differ in nothing else
        same = (method, number, s.params, s.generator, (s.options, s.idle_ops, s.idle_seconds) if method == "bounded" else None)
        if same not in done:
            r = measured(where(s), actions, s.params, method, s.options, s.idle_ops, s.idle_seconds, session)
            r["answer"] = [{"score": float(x), "session_id": int(i), "prefix_len": int(n)} for x, i, n in r["answer"]]
            done[same] = r
        out.append({"varied": s.varied, "value": float(s.value), "method": method, "trial": number, **done[same]})
    return pd.DataFrame(out, columns=RESULT_COLUMNS)


def trials(spark: SparkSession, held: DataFrame | None, settings: Sequence[Setting], methods: Sequence[str], n: int = 100, seed: int = 1, live: list[tuple[int, list]] | None = None) -> DataFrame:
    """A row per setting, method and trial, costs summed over shards, and whether the method's answer is that of `step` (null where that was not run).

    Settings with a generator make their own repository in the task; else `held` has the shards and `live` the trials.
    """
    columns = [c.split()[0] for c in RESULT.split(", ")]
    count = lambda method: min(n, FEWER.get(method, n))
    if held is None:
        jobs = [(i,) for i in range(len(settings))]

        def generated(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for frame in batches:
                for at in frame["setting"]:
                    s = settings[at]
                    repo = synth.local(s.generator).index()
                    some = live_prefixes(repo, n if s.generator.sessions < 50_000 else max(1, n // 4), seed)
                    row_of = {int(x): r for r, x in enumerate(repo.ids)}
                    jobs = [(s, m, i, x, [repo.payloads[a] for a in repo.sessions[row_of[x], :t]]) for m in methods for i, (x, t) in enumerate(some[: count(m)])]
                    yield _run(jobs, lambda _, repo=repo: repo, columns)

        found = spark.createDataFrame(jobs, "setting int").repartition(len(jobs), "setting").mapInPandas(generated, RESULT)
    else:
        chosen = spark.sparkContext.broadcast((list(settings), live))  # at most n live sessions
        parts = held.count()
        chunk = max(1, -(-n * parts // 16))  # a shard travels once for each method and chunk of trials, which has all settings
        jobs = [(m, a, min(a + chunk, count(m))) for m in methods for a in range(0, count(m), chunk)]

        def given(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            some, prefixes = chosen.value
            for frame in batches:
                for data, method, first, last in frame.itertuples(index=False):
                    repo = pickle.loads(data)
                    yield _run([(s, method, i, *prefixes[i]) for i in range(first, min(last, len(prefixes))) for s in some], lambda _, repo=repo: repo, columns)

        tasks = spark.createDataFrame(jobs, "method string, first int, last int")
        spread = held.crossJoin(F.broadcast(tasks)).repartition(max(4 * spark.sparkContext.defaultParallelism, len(jobs) * parts), "shard", "method", "first")
        found = spread.select("held", "method", "first", "last").mapInPandas(given, RESULT)
    by = ("varied", "value", "method", "trial", "t")
    found = cut(found)
    k = max(s.params.k for s in settings)
    sums = found.groupBy(*by).agg(*[F.sum(c).alias(c) for c in ("ops", "calls", "ms", "bytes", "idle_ops", "floor", "tree", "candidates", "pass_one", "pass_both", "n_candidates", "missing")], F.max("peak_mb").alias("peak_mb"), F.sum(F.expr(MODEL)).alias("model_ops"), F.count(F.lit(1)).alias("shards"))
    rows = found.select(*by, F.explode("answer").alias("a")).select(*by, F.round("a.score", 9).alias("score"), "a.session_id", "a.prefix_len")
    w = Window.partitionBy(*by).orderBy(F.desc("score"), "session_id", "prefix_len")
    best = rows.withColumn("place", F.row_number().over(w)).where(F.col("place") <= k)
    answer = best.groupBy(*by).agg(F.array_sort(F.collect_list(F.struct("place", "score", "session_id", "prefix_len"))).alias("answer"))
    exact = answer.where("method = 'step'").select("varied", "value", "trial", F.col("answer").alias("exact"))
    whole = answer.join(exact, ["varied", "value", "trial"], "left")
    same = lambda a, b: (F.size(a) == F.size(b)) & F.forall(F.arrays_zip(a.alias("l"), b.alias("r")), lambda x: (x["l"]["session_id"] == x["r"]["session_id"]) & (x["l"]["prefix_len"] == x["r"]["prefix_len"]))
    hits = F.size(F.array_intersect(F.transform("answer", lambda x: F.struct(x["session_id"], x["prefix_len"])), F.transform("exact", lambda x: F.struct(x["session_id"], x["prefix_len"]))))
    told = whole.select(*by, F.when(F.col("exact").isNotNull(), same(F.col("answer"), F.col("exact"))).alias("agrees"), (hits / F.size("exact")).alias("recall"))
    return sums.join(told, list(by), "left")


def summary(results: DataFrame) -> DataFrame:
    """Mean cost of each method at each value, how many times less than the naive and the step scan it takes (over the same trials), and whether all answers agree."""
    base = lambda m: results.where(F.col("method") == m).select("varied", "value", "trial", F.col("ms").alias(f"{m}_ms"), F.col("ops").alias(f"{m}_ops"))
    rows = results.join(base("step"), ["varied", "value", "trial"], "left").join(base("naive"), ["varied", "value", "trial"], "left")
    both = lambda a, b: F.sum(F.when(F.col(a).isNotNull(), F.col(a))) / F.sum(F.when(F.col(a).isNotNull(), F.col(b)))
    return rows.groupBy("varied", "value", "method").agg(
        F.count(F.lit(1)).alias("trials"), F.avg("ops").alias("mean_ops"), F.avg("calls").alias("mean_calls"), F.avg("ms").alias("mean_ms"), F.expr("percentile(ms, 0.5)").alias("median_ms"),
        both("step_ms", "ms").alias("times_less_than_step"), both("naive_ms", "ms").alias("times_less_than_naive"), both("step_ops", "ops").alias("ops_less_than_step"), both("naive_ops", "ops").alias("ops_less_than_naive"),
        F.avg("floor").alias("floor_ops"), F.avg("tree").alias("tree_ops"), F.avg("candidates").alias("candidate_ops"), F.avg("pass_one").alias("pass_one"),
        F.avg("pass_both").alias("pass_both"), F.avg("missing").alias("missing_vectors"), (F.sum("idle_ops") / F.greatest(F.sum("idle_ops") + F.sum("candidates") + F.sum("floor"), F.lit(1))).alias("idle_share"),
        F.max("bytes").alias("state_bytes"), F.max("peak_mb").alias("peak_mb"), F.avg("model_ops").alias("model_ops"), F.min("agrees").alias("agrees"), F.avg("recall").alias("recall"),
    )


P = ProblemParams()
#: Artificial repositories of the sweeps have the published defaults. Idle time covers all missing vectors unless it is what varies, as the published default of one second does.
G = GeneratorParams()
TRIALS = 100
#: Trials of the sweeps over generated repositories, which are made in the task that searches them; a setting of 100,000 sessions has a quarter.
GENERATED_TRIALS = 12


def sweep(varied: str) -> tuple[bool, list[Setting]]:
    """Whether the given repository is searched (else a generated one), and the points of a sweep."""
    gen = lambda **k: replace(G, **k)
    stress = lambda **k: replace(P, **k)
    points: dict[str, Callable[[], tuple[bool, list[Setting]]]] = {
        "beta": lambda: (True, [Setting("beta", b, stress(beta=b), idle_ops=0, idle_seconds=0.15) for b in (0.1, 0.2, 0.3, 0.4, 0.5, 0.6, 0.7, 0.8, 0.9, 1.0)]),
        "k": lambda: (True, [Setting("k", k, stress(k=k), idle_ops=0, idle_seconds=0.15) for k in (4, 8, 12, 18, 24)]),
        "delta": lambda: (False, [Setting("delta", d, stress(delta=d), generator=G) for d in (0.05, 0.1, 0.3, 0.6, 1.0)]),
        "idle": lambda: (True, [Setting("idle_ops", i, idle_ops=i) for i in (0, 1_000, 5_000, 20_000, 100_000)]),
        "idle_seconds": lambda: (True, [Setting("idle_seconds", i, idle_ops=0, idle_seconds=i) for i in (0.0, 0.03, 0.06, 0.12, 0.15, 0.24, 1.0)]),
        "clusters": lambda: (False, [Setting("clusters", c, generator=gen(clusters=c, actions_per_cluster=120_000 // c)) for c in (3_000, 6_000, 12_000, 24_000)]),
        "seeds": lambda: (False, [Setting("seed_share", s, generator=gen(seed_share=s)) for s in (0.06, 0.08, 0.10, 0.13, 0.16)]),
        "random": lambda: (False, [Setting("random_share", s, generator=gen(random_share=s)) for s in (0.0, 0.2, 0.4, 0.6, 0.8, 1.0)]),
        "dims": lambda: (False, [Setting("dims", d, generator=gen(dims=d)) for d in (5, 25, 100, 500)]),
        "radius": lambda: (False, [Setting("cluster_sd", r, generator=gen(cluster_sd=r)) for r in (0.003, 0.0075, 0.012)]),
        "sessions": lambda: (False, [Setting("sessions", n, generator=gen(sessions=n)) for n in (1_000, 3_000, 10_000, 30_000, 100_000)]),
        "length": lambda: (False, [Setting("length_mean", m, generator=gen(length_mean=m, length_sd=s)) for m, s in ((4, 3), (8, 3), (16, 3), (32, 12))]),
        "bounds": lambda: (True, [Setting("one", 1, options=BoundedOptions(use_two=False)), Setting("two", 2, options=BoundedOptions(use_one=False)), Setting("both", 3), Setting("no_tree", 4, options=BoundedOptions(use_tree=False)), Setting("no_early_exit", 5, options=BoundedOptions(use_early_exit=False))]),
    }
    return points[varied]()


SWEEPS = ("beta", "k", "delta", "idle", "idle_seconds", "clusters", "seeds", "random", "dims", "radius", "sessions", "length", "bounds")


def over(spark: SparkSession, packed: DataFrame, metric, settings: Sequence[Setting], methods: Sequence[str], n: int) -> DataFrame:
    packed = cut(packed.select("session_id", "payloads"))
    return trials(spark, shards(packed, metric), settings, methods, n, live=drawn_prefixes(packed, n, 1))


def run_sweep(spark: SparkSession, sf_dir: str, varied: str, repository: str = "events", n: int = TRIALS, methods: Sequence[str] = ("step", "bounded")) -> DataFrame:
    given, settings = sweep(varied)
    if given:
        return summary(over(spark, REPOSITORIES[repository].packed(spark, sf_dir), REPOSITORIES[repository].metric, settings, methods, n))
    return summary(trials(spark, None, settings, methods, min(n, GENERATED_TRIALS)))


EXACT = ("step", "naive", "matrix", "bounded")


def comparison(spark: SparkSession, sf_dir: str, repository: str = "events", n: int = TRIALS) -> DataFrame:
    """The exhaustive and the bounded methods over one given repository of any size."""
    return summary(over(spark, REPOSITORIES[repository].packed(spark, sf_dir), REPOSITORIES[repository].metric, [Setting("method", 0)], EXACT, n))


def comparison_generated(spark: SparkSession, sf_dir: str, sessions: int, n: int = TRIALS) -> DataFrame:
    """The same over a generated repository of the published defaults; 100,000 sessions are five shards."""
    rows = synth.repository(spark, replace(G, sessions=sessions))
    from ..functions.metrics import BOX
    from ..sources.repositories import pack

    return summary(over(spark, pack(rows), BOX, [Setting("sessions", sessions)], EXACT, n))


def closed_forms(spark: SparkSession, sf_dir: str, name: str, t: int = 6) -> DataFrame:
    """Evaluations of the exhaustive methods at step t, from the session lengths alone."""
    rows = REPOSITORIES[name].long(spark, sf_dir).groupBy("session_id").agg(F.max("pos").cast("bigint").alias("len"))
    sums = rows.agg(F.sum("len").alias("actions"), F.sum(F.col("len") * (F.col("len") + 1) / 2).cast("bigint").alias("cells"))
    return sums.select(F.explode(F.array(*[F.struct(F.lit(m).alias("method"), x.alias("ops")) for m, x in (("naive", F.col("cells") * t), ("matrix", F.col("actions") * t), ("step", F.col("actions")))])).alias("r")).select("r.method", "r.ops")


def model_cost(alpha: float, candidates: float, missing: float, mean_length: float) -> float:
    """Expected evaluations of a bounded step: the index search plus the catch-up of the candidates."""
    return alpha + candidates * missing * mean_length


def cheaper(radius: float, alpha: float, candidates: float, missing: float, sessions: int, actions: int) -> str:
    """Scan when the index cannot prune or its expected cost is above that of one step over all sessions."""
    return "bounded" if radius < 1 and model_cost(alpha, candidates, missing, actions / max(sessions, 1)) < actions else "step"


def choose(repo: LocalRepository, radius: float, expected_candidates: float, expected_missing: float, distances: np.ndarray) -> str:
    """The cheaper method over one repository."""
    if repo.tree is None:
        return "step"
    return cheaper(radius, repo.tree.predict_cost(radius, distances), expected_candidates, expected_missing, len(repo.ids), int(repo.lengths.sum()))


def drawn_actions(packed: DataFrame, n: int, seed: int) -> list:
    """Distinct actions of a repository of any size, the first by a hash."""
    rows = dictionary(unpack(packed)).select("action_id", "payload")
    return [plain(r.payload) for r in rows.orderBy(F.xxhash64("action_id", F.lit(seed)), "action_id").limit(n).collect()]


def by_shard(held: DataFrame, report: Callable[[LocalRepository], list[tuple]], schema: str) -> DataFrame:
    """The rows of a report on each shard, made in one task a shard."""
    names = [c.split()[0] for c in schema.split(", ")]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in batches:
            for data in frame["held"]:
                yield pd.DataFrame(report(pickle.loads(data)), columns=names)

    # a task takes one shard at a time
    return held.select("shard", "held").repartition(max(1, held.count()), "shard").select("held").mapInPandas(run, schema)


def opened_shards(spark: SparkSession, sf_dir: str, repository: str, sessions: int) -> tuple[DataFrame, DataFrame]:
    """A given repository of any size, packed and by shards."""
    packed = cut(REPOSITORIES[repository].packed(spark, sf_dir).select("session_id", "payloads"))
    return packed, shards(packed, REPOSITORIES[repository].metric, sessions)


def cost_report(spark: SparkSession, sf_dir: str, repository: str = "events", sample: int = 200, seed: int = 3, sessions: int = SHARD) -> DataFrame:
    """Predicted and measured evaluations of range searches of growing radius, summed over the trees of all shards; `actions` are those the trees hold, once for each tree."""
    packed, held = opened_shards(spark, sf_dir, repository, sessions)
    some = drawn_actions(packed, sample, seed)
    d = REPOSITORIES[repository].metric.block(some, some)[np.triu_indices(len(some), 1)]

    def report(repo: LocalRepository) -> list[tuple]:
        return [(radius, float(repo.tree.predict_cost(radius, d)), float(np.mean([repo.tree.range(q, radius)[2] for q in some[:20]])), len(repo.payloads)) for radius in (0.02, 0.05, 0.1, 0.2, 0.4, 0.8)]

    rows = by_shard(held, report, "radius double, predicted double, measured double, actions bigint")
    return rows.groupBy("radius").agg(F.sum("predicted").alias("predicted"), F.sum("measured").alias("measured"), F.sum("actions").cast("int").alias("actions"))


def level_report(spark: SparkSession, sf_dir: str, repository: str = "events", sessions: int = SHARD) -> DataFrame:
    """Nodes and mean covering radius by level over the trees of all shards, for each way of splitting."""
    _, held = opened_shards(spark, sf_dir, repository, sessions)

    def report(repo: LocalRepository) -> list[tuple]:
        return [(split, *x) for split in ("sum_radii", "random", "balanced") for x in (repo if split == "sum_radii" else repo.index(20, split)).tree.level_stats()]

    rows = by_shard(held, report, "split string, level int, nodes int, mean_radius double")
    return rows.groupBy("split", "level").agg(F.sum("nodes").cast("int").alias("nodes"), (F.sum(F.col("nodes") * F.col("mean_radius")) / F.sum("nodes")).alias("mean_radius"))


def choices(spark: SparkSession, sf_dir: str, repository: str = "events", sample: int = 150, seed: int = 1, sessions: int = SHARD) -> DataFrame:
    """The cheaper method at growing radius and share of candidates; the cost of the index is that of the trees of all shards."""
    packed, held = opened_shards(spark, sf_dir, repository, sessions)
    some = drawn_actions(packed, sample, seed)
    d = REPOSITORIES[repository].metric.block(some, some)[np.triu_indices(len(some), 1)]
    radii = (0.05, 0.2, 0.5, 1.0)
    report = lambda repo: [(r, float(repo.tree.predict_cost(r, d)), len(repo.ids), int(repo.lengths.sum())) for r in radii]
    found = by_shard(held, report, "radius double, alpha double, n bigint, total bigint").groupBy("radius").agg(F.sum("alpha").alias("alpha"), F.sum("n").alias("n"), F.sum("total").alias("total")).collect()
    rows = [(r.radius, share, cheaper(r.radius, r.alpha, share * r.n, 1.0, r.n, r.total)) for r in sorted(found) for share in (0.01, 0.3, 1.0)]
    return spark.createDataFrame(rows, "radius double, candidate_share double, method string")


def grid_accuracy(
    spark: SparkSession, sf_dir: str, repository: str = "orders", n: int = 40, among: int = 5, key: Callable = lambda p: (p["priority"], p["status"]), seed: int = 5, sessions: int = SHARD
) -> DataFrame:
    """Share of held-out sessions whose last action is of the kind of one of the first `among` recommended, over a grid of parameters.

    Every held-out session is searched in every shard, and the best k of the shards' answers vote. A shorter answer is the beginning of a longer one, so each decay
    and penalty is searched once; similarities are asked for once for all of them.
    """
    packed, held = opened_shards(spark, sf_dir, repository, sessions)
    usable = packed.where(F.size("payloads") >= 3)
    chosen = [(r.session_id, [plain(p) for p in r.payloads]) for r in usable.orderBy(F.xxhash64("session_id", F.lit(seed)), "session_id").limit(n).collect()]
    sizes, settings = (4, 12), [(beta, delta) for beta in (0.5, 0.9) for delta in (0.1, 0.5)]

    def report(repo: LocalRepository) -> list[tuple]:
        out = []
        for session, actions in chosen:
            known = None
            for beta, delta in settings:
                search = LocalSearch(repo, ProblemParams(beta, delta, max(sizes)), "step", skip=session)
                for score, row, at in search.replay(actions[:-1], known):
                    follows = [str(x) for x in key(repo.payloads[repo.sessions[row, at]])] if at < repo.lengths[row] else None
                    out.append((session, beta, delta, int(repo.ids[row]), at, score, follows))
                known = search.history
        return out

    found = by_shard(held, report, "held_out bigint, beta double, delta double, session_id bigint, prefix_len int, score double, follows array<string>")
    answers: dict[tuple, list] = {}
    for r in topk.take(found, max(sizes), ["held_out", "beta", "delta"]).collect():
        answers.setdefault((r.held_out, r.beta, r.delta), []).append(r)
    rows = []
    for beta, delta in settings:
        for k in sizes:
            hits = 0
            for session, actions in chosen:
                votes: dict[tuple, float] = {}
                for r in sorted(answers.get((session, beta, delta), []), key=lambda r: r.rank)[:k]:
                    if r.follows is not None:
                        votes[tuple(r.follows)] = votes.get(tuple(r.follows), 0.0) + r.score
                best = sorted(votes, key=lambda x: (-votes[x], x))[:among]
                hits += tuple(str(x) for x in key(actions[-1])) in best
            rows.append((beta, delta, k, hits / max(len(chosen), 1)))
    return spark.createDataFrame(rows, "beta double, delta double, k int, hit_rate double")


def metricised(spark: SparkSession, sf_dir: str, kind: str, constant: str = "safe", sessions: int = 12, steps: int = 3) -> DataFrame:
    """A metricised baseline on a small slice of orders, with its recall against the scan and its action comparisons."""
    from ..operators.metricise import tree_search
    from ..operators.local import LocalSearch

    packed = REPOSITORIES["orders"].packed(spark, sf_dir).where(F.col("session_id") <= sessions).collect()
    rows = [(r.session_id, [plain(p) for p in r.payloads]) for r in sorted(packed, key=lambda r: r.session_id)]
    live, rest = rows[0][1][:steps], rows[1:]
    found, ops = tree_search(rest, live, REPOSITORIES["orders"].metric, P, kind, constant)
    search = LocalSearch(LocalRepository.of(rest, REPOSITORIES["orders"].metric), P, "step")
    for a in live:
        exact = search.act(a)
    truth = {(s, n) for _, s, n in exact}
    recall = len(truth & {(s, n) for _, s, n in found}) / max(len(truth), 1)
    naive = len(live) * sum(len(a) * (len(a) + 1) // 2 for _, a in rest)
    out = [(kind, constant, i, int(s), int(n), float(x), float(recall), int(ops), int(naive)) for i, (x, s, n) in enumerate(found, 1)]
    return spark.createDataFrame(out, "kind string, constant string, rank int, session_id bigint, prefix_len int, score double, recall double, ops bigint, naive_ops bigint")
