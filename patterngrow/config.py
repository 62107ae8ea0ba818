"""Parameters of mining and their validation."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class MinSup:
    """Minimum support, inclusive: a count, or a fraction in integers."""

    n: int | None = None
    num: int | None = None
    den: int | None = None

    @staticmethod
    def count(n: int) -> MinSup:
        if n < 1:
            raise ValueError("a support count is at least 1")
        return MinSup(n=n)

    @staticmethod
    def ratio(num: int, den: int) -> MinSup:
        if den <= 0 or not 0 < num <= den:
            raise ValueError("a support fraction is above 0 and at most 1")
        return MinSup(num=num, den=den)

    def resolve(self, n_txn: int) -> int:
        """The smallest count that reaches the threshold among ``n_txn`` transactions."""
        if self.n is not None:
            return self.n
        return max(1, -(-self.num * n_txn // self.den))


METHODS = ("sequential", "sharded", "recursive", "apriori", "eclat", "enumerate", "builtin")
RULES = ("depth_then_either", "depth", "header", "depth_or_header", "estimate")


@dataclass(frozen=True)
class MineConfig:
    """Options of the miners; the defaults are those of the recursive method.

    ``q``: number of item groups (None: chosen from the number of items).
    ``delta``: load threshold (None: ``delta_quantile`` of the kept depths of the
    top trees, by default their median). ``decide``: the worker that builds a tree
    measures it ('worker'), or relational plans measure and split all trees
    ('plan'); plans are also taken if a shard has ``max_cells`` or more, so that no
    worker holds it. ``rebuild``: conditional trees are written as projected rows
    ('materialise', which 'auto' takes), or named and conditioned again from the
    stored shard ('replay'). ``keying``: 'owner' makes one child record per owned
    item; 'pair' one per pair of owned items, whose duplicates are dropped.
    ``kernel_budget``: growth calls after which a worker of the recursive method
    returns the rest of a tree as tasks of the next generation, however light
    the tree was predicted to be (None: never). ``max_generations``: an error is raised
    if tasks are left after so many. ``log``: what the run log has of tasks that were
    done by the worker that made them, 'cells' all, 'tasks' no cells, 'none' nothing.
    """

    minsup: MinSup
    k: int | None = None
    scope: str = "containing"
    q: int | None = None
    groups: str = "round_robin"
    delta: int | None = None
    delta_quantile: float = 0.5
    decide: str = "worker"
    heavy_rule: str = "depth_then_either"
    rebuild: str = "auto"
    keying: str = "owner"
    prune: str = "items"
    local_filter: bool = True
    max_len: int | None = None
    heap_prune: bool = False
    kernel_budget: int | None = 200_000
    max_cells: int = 4_000_000
    max_generations: int | None = None
    checkpoint_dir: str | None = None
    broadcast_items: int = 100_000
    schedule: str = "generation"
    log: str = "cells"

    def __post_init__(self):
        if self.heavy_rule not in RULES:
            raise ValueError(f"heavy_rule is one of {RULES}")
        if self.scope not in ("containing", "rarest"):
            raise ValueError("scope is 'containing' or 'rarest'")
        if self.rebuild not in ("auto", "replay", "materialise"):
            raise ValueError("rebuild is 'auto', 'replay' or 'materialise'")
        if self.keying not in ("owner", "pair"):
            raise ValueError("keying is 'owner' or 'pair'")
        if self.decide not in ("worker", "plan"):
            raise ValueError("decide is 'worker' or 'plan'")
        if self.prune not in ("none", "items", "fixpoint"):
            raise ValueError("prune is 'none', 'items' or 'fixpoint'")
        if self.log not in ("cells", "tasks", "none"):
            raise ValueError("log is 'cells', 'tasks' or 'none'")
        if self.schedule not in ("generation", "per_shard"):
            raise ValueError("schedule is 'generation' or 'per_shard'")
        for name in ("k", "q", "max_len", "kernel_budget", "max_generations"):
            value = getattr(self, name)
            if value is not None and value < 1:
                raise ValueError(f"{name} is at least 1")

    def delta_options(self) -> dict:
        return {"how": "quantile", "p": self.delta_quantile}
