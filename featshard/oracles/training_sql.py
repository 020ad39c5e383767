"""Whole training runs as DuckDB SQL, in the row-wise order and from the raw tables."""

from __future__ import annotations

from featshard.models.specs import ModelSpec
from featshard.sampling import draws_duck, two_phase_duck
from featshard.updaters import TrainConfig


def _weights(spec: ModelSpec) -> str:
    return ", ".join(f"w{u}" for u in range(spec.units))


def steps(fixture: str, spec: ModelSpec, cfg: TrainConfig, blocks: int, lost: dict[int, int] | None = None) -> tuple[str, str]:
    """CTE text up to the last model, and that model's name. With the full sampler the batch is all rows."""
    if cfg.sampler == "full":
        draws = f"draws AS (SELECT t, block_id::BIGINT * 4294967296 + off AS point_no, block_id, off FROM pts, range(1, {cfg.iterations + 1}) a(t))"
    elif cfg.sampler in ("bernoulli", "sequential"):
        draws = draws_duck(cfg, blocks)
    else:
        draws = two_phase_duck(cfg.iterations, cfg.batch, cfg.seed, blocks)
    ctes = [fixture, draws, "slice AS MATERIALIZED (SELECT t, point_no, feature_id, x, y FROM cells JOIN draws USING (block_id, off))"]
    state = [f"0e0 AS {s}{u}" for s in cfg.updater.state for u in range(spec.units)]
    init = ", ".join([f"{e} AS w{u}" for u, e in enumerate(spec.init_sql)] + state)
    ctes.append(f"m0 AS MATERIALIZED (SELECT feature_id, {init} FROM (SELECT DISTINCT feature_id FROM slice))")
    counted = "1e0 / (SELECT count(*) FROM draws WHERE t = {t})"
    scale = {"full": "1e0 / (SELECT count(*) FROM pts)", "bernoulli": counted, "sequential": counted}.get(cfg.sampler, f"1e0 / {cfg.batch}")
    for t in range(1, cfg.iterations + 1):
        stats = ", ".join(f"{e} AS s{u}" for u, e in enumerate(spec.partial))
        ctes.append(f"s{t} AS MATERIALIZED (SELECT point_no, any_value(y) AS y, {stats} FROM slice JOIN m{t - 1} USING (feature_id) WHERE t = {t} GROUP BY point_no)")
        ctes.append(f"c{t} AS MATERIALIZED (SELECT point_no, {', '.join(f'{e} AS c{i}' for i, e in enumerate(spec.coefs))} FROM s{t})")
        sums = ", ".join(f"{e} AS g{i}" for i, e in enumerate(spec.sums))
        ctes.append(f"g{t} AS MATERIALIZED (SELECT feature_id, {sums} FROM slice JOIN c{t} USING (point_no) WHERE t = {t} GROUP BY feature_id)")
        cols = []
        for u, g in enumerate(spec.grads):
            total = f"(coalesce(({g}) * ({scale.replace('{t}', str(t)) if cfg.reduction == 'mean' else '1e0'}), 0e0) + {cfg.reg_sql(f'w{u}')})"
            cols += [f"{e} AS {n}{u}" for n, e in cfg.updater.sql(f"w{u}", total, {s: f"{s}{u}" for s in cfg.updater.state}, t).items()]
        made = f"SELECT feature_id, {', '.join(cols)} FROM m{t - 1} LEFT JOIN g{t} USING (feature_id)"
        if lost and t in lost:
            zero = ", ".join(f"CASE WHEN feature_id % {cfg.shards} = {lost[t]} THEN 0e0 ELSE w{u} END AS w{u}" for u in range(spec.units))
            made = f"SELECT feature_id, {zero} FROM ({made})"
        ctes.append(f"m{t} AS MATERIALIZED ({made})")
    return ", ".join(ctes), f"m{cfg.iterations}"


def model_sql(fixture: str, spec: ModelSpec, cfg: TrainConfig, blocks: int = 16, lost: dict[int, int] | None = None) -> str:
    ctes, last = steps(fixture, spec, cfg, blocks, lost)
    return f"WITH {ctes} SELECT feature_id, {', '.join(f'round(w{u}, 6) + 0e0 AS w{u}' for u in range(spec.units))} FROM {last}"


def scores_cte(spec: ModelSpec, last: str) -> str:
    """CTE ``scored`` (block_id, off, y, s0..) of every row under model ``last``."""
    w = ", ".join(f"coalesce(w{u}, {e}) AS w{u}" for u, e in enumerate(spec.init_sql))
    stats = ", ".join(f"{e} AS s{u}" for u, e in enumerate(spec.partial))
    zero = ", ".join(f"coalesce(s{u}, 0e0) AS s{u}" for u in range(spec.units))
    return (
        f"allcells AS (SELECT block_id, off, feature_id, x, {w} FROM cells LEFT JOIN {last} USING (feature_id)), "
        f"dots AS (SELECT block_id, off, {stats} FROM allcells GROUP BY block_id, off), "
        f"scored AS MATERIALIZED (SELECT block_id, off, y, {zero} FROM pts LEFT JOIN dots USING (block_id, off))"
    )


def objective_sql(fixture: str, spec: ModelSpec, cfg: TrainConfig, blocks: int = 16) -> str:
    ctes, last = steps(fixture, spec, cfg, blocks)
    each = {"none": "0e0", "l2": " + ".join(f"w{u} * w{u}" for u in range(spec.units)), "l1": " + ".join(f"abs(w{u})" for u in range(spec.units))}[cfg.reg]
    return f"WITH {ctes}, {scores_cte(spec, last)} SELECT round((SELECT avg({spec.loss}) FROM scored) + {cfg.lam!r} * (SELECT sum({each}) FROM {last}), 6) + 0e0 AS objective"


def curve_sql(fixture: str, spec: ModelSpec, cfg: TrainConfig, blocks: int = 16) -> str:
    ctes, _ = steps(fixture, spec, cfg, blocks)
    rows = " UNION ALL ".join(f"SELECT {t}::INT AS iter, round(sum({spec.loss}) / {cfg.batch}, 6) + 0e0 AS loss FROM s{t}" for t in range(1, cfg.iterations + 1))
    return f"WITH {ctes} {rows}"
