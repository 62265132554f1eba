"""Registered searches: every exhaustive method over several repositories, prefix vectors, and sessions of letters."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import ProblemParams
from ..functions import align, metrics
from ..operators import scans, topk
from ..operators.state import cut
from ..sources.repositories import REPOSITORIES, read
from . import oracle

P = ProblemParams()
STEPS = 6
SEARCHED = {"orders": 6, "events": 6, "lines": 6, "turns": 6, "vectors": 6}
#: Matrices per prefix or session are expensive, so their queries over large repositories take the sessions whose id this divides.
METHODS = ("naive", "matrix", "step", "hof", "window")


def opened(spark: SparkSession, sf_dir: str, name: str, actions: int = STEPS, exclude: bool = True, once: bool = False) -> tuple[DataFrame, DataFrame]:
    """A packed repository without the live session, and the live session; with `once` it is packed into a table first, for searches that read it again and again."""
    repo = REPOSITORIES[name].packed(spark, sf_dir)
    repo = cut(repo) if once else repo
    sid, live = scans.live_session(repo, actions)
    return (repo.where(F.col("session_id") != F.lit(sid)) if exclude else repo), live


def searched(spark: SparkSession, sf_dir: str, name: str, method: str, params: ProblemParams = P, actions: int = STEPS, exclude: bool = True) -> DataFrame:
    """All steps of the stock live session by one exhaustive method."""
    spec = REPOSITORIES[name]
    repo, live = opened(spark, sf_dir, name, actions, exclude, once=method == "naive")
    if method == "naive":
        scored = scans.naive(repo, live, spec.metric, params)
    elif method == "matrix":
        scored = scans.matrix(repo, live, spec.metric, params)
    elif method == "hof":
        scored = scans.replay_hof(repo, live, spec.metric, params)
    elif method == "window":
        from ..sources.repositories import unpack

        scored = scans.replay_window(unpack(repo), live, spec.metric, params)
    else:
        scored = scans.replay_arrow(repo, live, spec.metric, params)
    return topk.rounded(topk.take(scored, params.k, ["t"]))


def prefix_vectors(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Scores of every prefix after the last step, by steps in the JVM."""
    spec = REPOSITORIES[name]
    repo, live = opened(spark, sf_dir, name)
    rows = repo.crossJoin(F.broadcast(scans.actions_of(live))).select("session_id", align.prefix_vector(F.col("actions"), F.col("payloads"), spec.metric, P).alias("vec"))
    return topk.exploded(rows).select("session_id", F.col("prefix_len").alias("pos"), F.round(F.col("score") + F.lit(2.718e-10), 6).alias("score"))


#: Sessions of letters: an order's status is its letter, upper case where it is urgent or of high priority; one session for each customer, the oldest (phi) or the newest (psi) order first.
LETTERS = {"phi": "", "psi": " DESC"}
_LETTER = "CASE WHEN o_orderpriority < '3' THEN upper(translate(o_orderstatus, 'FOP', 'abc')) ELSE translate(o_orderstatus, 'FOP', 'abc') END"


def letter_sessions(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """session_id, session (an array of letters) of every customer with orders."""
    letter = F.expr(_LETTER).alias("letter")
    rows = read(spark, sf_dir, "orders").select(F.col("o_custkey").alias("session_id"), F.struct("o_orderdate", "o_orderkey", letter).alias("x"))
    return rows.groupBy("session_id").agg(F.transform(F.sort_array(F.collect_list("x"), asc=name == "phi"), lambda x: x["letter"]).alias("session"))


def letters_sql(name: str) -> str:
    order = LETTERS[name]
    return f"SELECT o_custkey AS session_id, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate{order}, o_orderkey{order})::INTEGER AS pos, {_LETTER} AS payload FROM orders"


def live_sql(live: str) -> str:
    return " UNION ALL ".join(f"SELECT {i} AS t, '{c}' AS payload" for i, c in enumerate(live, 1))


def _live(live: str) -> Column:
    return F.array(*[F.lit(c) for c in live])


def _means(*by: str) -> list[Column]:
    return [*by, F.col("sessions"), F.round(F.col("mean") + F.lit(1e-9), 6).alias("mean"), F.round(F.col("most") + F.lit(1e-9), 6).alias("most")]


_MEANS_SQL = "count(*) AS sessions, round(avg(v) + 1e-9, 6) AS mean, round(max(v) + 1e-9, 6) AS most"


def _summed(cells: DataFrame, *by: str) -> DataFrame:
    return cells.groupBy(*by).agg(F.count(F.lit(1)).alias("sessions"), F.avg("v").alias("mean"), F.max("v").alias("most")).select(*_means(*by))


def letters_matrix(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The alignment matrix cell by cell, its mean and its largest value over all sessions that have the cell."""
    rows = letter_sessions(spark, sf_dir, name).select(align.matrix(_live("ABAB"), F.col("session"), metrics.LetterCase(), P).alias("m"))
    cells = rows.select(F.posexplode("m").alias("i", "row")).select("i", F.posexplode("row").alias("j", "v"))
    return _summed(cells, "i", "j")


def letters_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Prefix vectors after four and five actions, over all sessions."""
    out = None
    for name in LETTERS:
        sessions = letter_sessions(spark, sf_dir, name)
        for live in ("ABAB", "ABABc", "ABABC"):
            rows = sessions.select(F.lit(name).alias("name"), F.lit(live).alias("live"), F.posexplode(align.prefix_vector(_live(live), F.col("session"), metrics.LetterCase(), P)).alias("pos", "v"))
            out = rows if out is None else out.union(rows)
    return _summed(out, "name", "live", "pos")


def letter_case_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The similarity of every two letters of the orders."""
    letters = read(spark, sf_dir, "orders").select(F.expr(_LETTER).alias("x")).distinct()
    pairs = letters.crossJoin(F.broadcast(letters.withColumnRenamed("x", "y")))
    return pairs.select("x", "y", F.round(metrics.LetterCase().similarity(F.col("x"), F.col("y")), 6).alias("similarity"))


def _letters_matrix_sql(name: str) -> str:
    """A cell is the score of its two prefixes, decayed to the ends of both sessions."""
    n = 4
    cells = " UNION ALL ".join(
        [f"SELECT {i} AS i, pos AS j, v * pow({P.beta}::DOUBLE, {n - i} + len - pos) AS v FROM v{i} JOIN l USING (session_id)" for i in range(n + 1)] + [f"SELECT {i} AS i, 0 AS j, 0.0::DOUBLE AS v FROM l" for i in range(n + 1)]
    )
    return f"WITH s AS MATERIALIZED ({letters_sql(name)}), l AS (SELECT session_id, max(pos) AS len FROM s GROUP BY 1), a AS ({live_sql('ABAB')}), {oracle.steps(metrics.LetterCase(), P, n)} SELECT i, j, {_MEANS_SQL} FROM ({cells}) GROUP BY 1, 2"


def _letters_vectors_sql() -> str:
    parts = []
    for name in LETTERS:
        for live in ("ABAB", "ABABc", "ABABC"):
            n = len(live)
            parts.append(
                f"SELECT * FROM (WITH s AS MATERIALIZED ({letters_sql(name)}), a AS ({live_sql(live)}), {oracle.steps(metrics.LetterCase(), P, n)} SELECT '{name}' AS name, '{live}' AS live, pos, {_MEANS_SQL} FROM v{n} GROUP BY pos"
                f" UNION ALL SELECT '{name}', '{live}', 0, count(DISTINCT session_id), 0.0, 0.0 FROM s)"
            )
    return " UNION ALL ".join(parts)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    out: dict[str, Callable] = {}
    for name in SEARCHED:
        for method in METHODS:
            out[f"{name}_topk_{method}"] = partial(searched, name=name, method=method)
    for name in ("orders", "events", "lines", "turns"):
        out[f"{name}_prefix_vector"] = partial(prefix_vectors, name=name)
    out["orders_topk_included"] = partial(searched, name="orders", method="step", exclude=False)
    out["letters_matrix_phi"] = partial(letters_matrix, name="phi")
    out["letters_matrix_psi"] = partial(letters_matrix, name="psi")
    out["letters_vectors"] = letters_vectors
    out["letter_case_table"] = letter_case_table
    return out


def oracle_sql() -> dict[str, str]:
    out = {f"{name}_topk_{method}": oracle.topk(REPOSITORIES[name], P, STEPS) for name in SEARCHED for method in METHODS}
    out |= {f"{name}_prefix_vector": oracle.vectors(REPOSITORIES[name], P, STEPS) for name in ("orders", "events", "lines", "turns")}
    out["orders_topk_included"] = oracle.topk(REPOSITORIES["orders"], P, STEPS, exclude=False)
    out["letters_matrix_phi"], out["letters_matrix_psi"] = _letters_matrix_sql("phi"), _letters_matrix_sql("psi")
    out["letters_vectors"] = _letters_vectors_sql()
    out["letter_case_table"] = f"WITH l AS (SELECT DISTINCT {_LETTER} AS x FROM orders), r AS (SELECT x AS y FROM l) SELECT x, y, round(1 - {metrics.LetterCase().sql('x', 'y')}, 6) AS similarity FROM l, r"
    return out
