"""SQL of the test oracle: the search as chained relational steps over a repository's own SQL definition."""

from __future__ import annotations

from ..config import ProblemParams
from ..functions.metrics import ActionMetric
from ..sources.repositories import Repository


def _power(base: float, exponent: str) -> str:
    return f"pow({base}::DOUBLE, {exponent})"


def live_ctes(repo: Repository, actions: int, exclude: bool = True, keep: str = "TRUE") -> str:
    """r: the repository, lv: the live session's id, a: its actions by t, s: the sessions searched."""
    other = "session_id <> sid" if exclude else "TRUE"
    return f"""r AS MATERIALIZED ({repo.sql}),
    lv AS (SELECT min(session_id) AS sid FROM (SELECT session_id, max(pos) AS len FROM r GROUP BY session_id) WHERE len >= {actions}),
    a AS (SELECT pos AS t, payload FROM r, lv WHERE session_id = sid AND pos <= {actions}),
    s AS (SELECT session_id, pos, payload FROM r, lv WHERE {other} AND {keep})"""


def steps(metric: ActionMetric, params: ProblemParams, actions: int) -> str:
    """v0 to v<n>: the score of every prefix after each action. Skipping repository actions is a running maximum."""
    b, d = params.beta, params.delta
    ctes = ["v0 AS (SELECT session_id, pos, payload, 0.0::DOUBLE AS v FROM s)"]
    for t in range(1, actions + 1):
        sim = f"(1.0::DOUBLE - {metric.sql('q', 'payload')})"
        free = f"greatest(coalesce(lag(v) OVER w, 0.0::DOUBLE) * {b * b!r}::DOUBLE + {sim}, v * {b}::DOUBLE - {d}::DOUBLE, 0.0::DOUBLE)"
        ctes.append(f"b{t} AS (SELECT session_id, pos, payload, {free} AS b FROM v{t - 1}, (SELECT payload AS q FROM a WHERE t = {t}) WINDOW w AS (PARTITION BY session_id ORDER BY pos))")
        if b == 1:
            value = f"max(b + {d}::DOUBLE * pos) OVER w - {d}::DOUBLE * pos"
        else:
            c = d / (1 - b)
            value = f"{_power(b, 'pos')} * (max((b + {c!r}::DOUBLE) / {_power(b, 'pos')}) OVER w) - {c!r}::DOUBLE"
        ctes.append(f"v{t} AS MATERIALIZED (SELECT session_id, pos, payload, greatest(0.0::DOUBLE, {value}) AS v FROM b{t} WINDOW w AS (PARTITION BY session_id ORDER BY pos ROWS UNBOUNDED PRECEDING))")
    return ",\n    ".join(ctes)


def topk(repo: Repository, params: ProblemParams, actions: int = 6, exclude: bool = True, metric: ActionMetric | None = None, keep: str = "TRUE", only_last: bool = False) -> str:
    """The answers of every step."""
    metric = metric or repo.metric
    parts = [
        f"SELECT {t} AS t, row_number() OVER (ORDER BY round(v, 9) DESC, session_id, pos)::INTEGER AS rank, session_id, pos AS prefix_len, round(v + 1e-9::DOUBLE, 6) AS score FROM v{t}"
        for t in range(actions if only_last else 1, actions + 1)
    ]
    union = " UNION ALL ".join(f"SELECT * FROM ({p}) WHERE rank <= {params.k}" for p in parts)
    return f"WITH {live_ctes(repo, actions, exclude, keep)},\n    {steps(metric, params, actions)}\n    SELECT t::INTEGER AS t, rank, session_id, prefix_len, score FROM ({union})"


def vectors(repo: Repository, params: ProblemParams, actions: int = 6, keep: str = "TRUE") -> str:
    """The score of every prefix after the last action."""
    return f"WITH {live_ctes(repo, actions, True, keep)},\n    {steps(repo.metric, params, actions)}\n    SELECT session_id, pos, round(v + 2.718e-10::DOUBLE, 6) AS score FROM v{actions}"
