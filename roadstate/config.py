"""Parameters of the model and their defaults."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class ModelParams:
    alpha: int = 15  # interval length in minutes
    period: tuple[int, int] = (6 * 60, 20 * 60)  # minutes of the cycle that count, from and to
    cycle: int = 24 * 60  # minutes of a cycle
    cycle_start: str = "2024-01-01 00:00:00"
    lam: float = 0.3  # weight of the cost distance against the time distance
    order: int = 1  # order of the neighborhood
    folds: int = 10
    fold_rule: str = "shuffled"  # or 'sorted'
    min_costs: int = 5
    min_costs_rule: str = "gt"  # a slot is re-fitted if it has more costs ('gt') or at least as many ('ge')
    eps: float = 0.02  # prior mass of each state that is not the slot's default
    k_mix_max: int = 12
    s_max: int = 12
    em_tol: float = 1e-6
    em_iters: int = 200
    var_floor: float = 1e-4  # times the edge's variance
    elbow_drop: float = 0.05
    elbow_run: int = 3
    kl_nodes: int = 513
    kl_sigma: float = 8.0
    divergence: str = "simpson"  # 'simpson', 'montecarlo' or 'variational'
    first_divergence: str = "zero"  # or 'wrap'
    final_fit: str = "all"  # or 'last_fold'
    adjacency: str = "clock"  # or 'sequence'
    config_limit: int = 1 << 20
    prune: float = 0.0
    bin_width: float = 0.0
    theta_iters: int = 20

    def __post_init__(self) -> None:
        if not 0 <= self.lam <= 1:
            raise ValueError("lam lies between 0 and 1")
        if self.eps > 0 and self.s_max > int(1 / self.eps) - 1:
            raise ValueError("s_max states at eps leave no mass for the default state")
        if (self.period[1] - self.period[0]) % self.alpha:
            raise ValueError("the period is a whole number of intervals")

    @property
    def slots(self) -> int:
        return (self.period[1] - self.period[0]) // self.alpha

    def but(self, **changes) -> ModelParams:
        return replace(self, **changes)


#: Setting of the correctness runs: hourly intervals, all day.
HOURLY = ModelParams(alpha=60, period=(0, 24 * 60))
#: Weekly cycle of daily intervals for the lanes between regions.
LANES = ModelParams(alpha=24 * 60, period=(0, 7 * 24 * 60), cycle=7 * 24 * 60, cycle_start="1995-01-02 00:00:00")
