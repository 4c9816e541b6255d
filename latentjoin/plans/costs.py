"""Byte and operation counts of the join strategies, and the choice between them."""

from __future__ import annotations

from dataclasses import dataclass

#: Interactions, users and items of the published data sets: movie ratings, song ratings, generated ratings.
PUBLISHED = {"D1": (100_480_507, 480_189, 17_770), "D2": (717_872_016, 1_823_179, 136_736), "D3": (5_231_536_647, 25_000_000, 106_620)}
RATING_BYTES, FACTOR_BYTES = 4, 8


class CapacityError(ValueError):
    """A forced strategy does not fit; the message holds the whole table of candidates."""


def broadcast_bytes(users: int, items: int, rank: int, width: int = FACTOR_BYTES) -> int:
    """Memory on each machine: one copy of the larger factor."""
    return max(users, items) * rank * width


def traffic_broadcast(entities: int, rank: int, machines: int, width: int = FACTOR_BYTES) -> int:
    return entities * rank * machines * width


def traffic_repartition(interactions: int, entities: int, rank: int, replication: int = 3, width: int = FACTOR_BYTES, key_bytes: int = 0) -> tuple[int, int, int, int]:
    """Join, materialise, regroup and total; ``key_bytes`` a record count too if wished."""
    join = interactions * (RATING_BYTES + key_bytes) + entities * (rank * width + key_bytes)
    regroup = interactions * (rank * width + key_bytes)
    return join, join * replication, regroup, join * (1 + replication) + regroup


def crossover_machines(interactions: int, entities: int, rank: int, replication: int = 3) -> float:
    """Machines at which a broadcast half-step moves as much as a repartition one."""
    return traffic_repartition(interactions, entities, rank, replication)[3] / traffic_broadcast(entities, rank, 1)


def crossover_iteration(interactions: int, users: int, items: int, rank: int, replication: int = 3) -> float:
    both = sum(traffic_repartition(interactions, e, rank, replication)[3] for e in (users, items))
    return both / traffic_broadcast(users + items, rank, 1)


def flops(interactions: int, users: int, items: int, rank: int) -> tuple[int, int]:
    """An iteration's solves, and its normal equations."""
    return (users + items) * rank**3, 2 * interactions * rank**2


@dataclass(frozen=True)
class ClusterSpec:
    machines: int = 26
    memory: int = 32 << 30
    tasks: int = 26 * 16
    replication: int = 3
    share: float = 0.25  # of a machine's memory that a factor may take

    @property
    def budget(self) -> int:
        return int(self.memory * self.share)


@dataclass(frozen=True)
class Candidate:
    strategy: str
    feasible: bool
    bytes: int
    stages: int


def fits_broadcast(users: int, items: int, rank: int, memory: int, width: int = FACTOR_BYTES) -> bool:
    return broadcast_bytes(users, items, rank, width) <= memory


def candidates(interactions: int, solved: int, fixed: int, rank: int, cluster: ClusterSpec) -> list[Candidate]:
    """What one half-step costs by each strategy; ``solved`` and ``fixed`` are the numbers of ids on both sides."""
    copy, system = fixed * rank * FACTOR_BYTES, rank * (rank + 3) // 2 * 8
    repartition = traffic_repartition(interactions, fixed, rank, cluster.replication)[3]
    combine = interactions * RATING_BYTES + copy + min(interactions * rank * 8, solved * cluster.tasks * system)
    degree = max(1, interactions // max(1, fixed))
    return [
        Candidate("broadcast", copy <= cluster.budget, copy * cluster.machines, 1),
        Candidate("sliced", copy <= 16 * cluster.budget, copy * cluster.machines, 2),
        Candidate("gram_push", solved * system <= cluster.budget, solved * system * cluster.tasks, 2),
        Candidate("combine", True, combine, 3),
        Candidate("routed", True, copy * min(cluster.tasks, degree), 3),
        Candidate("repartition", True, repartition, 4),
    ]


def choose_strategy(interactions: int, solved: int, fixed: int, rank: int, cluster: ClusterSpec, force: str | None = None, allowed: list[str] | None = None) -> tuple[Candidate, list[Candidate]]:
    """The feasible candidate of least bytes (then of fewest stages), and the whole table; of ``allowed`` strategies only, if given."""
    table = [c for c in candidates(interactions, solved, fixed, rank, cluster) if allowed is None or c.strategy in allowed]
    if force:
        wanted = next((c for c in table if c.strategy == force), None)
        if wanted is None:
            raise ValueError(f"unknown strategy {force!r}")
        if not wanted.feasible:
            raise CapacityError(f"{force} does not fit: {table}")
        return wanted, table
    return min((c for c in table if c.feasible), key=lambda c: (c.bytes, c.stages)), table
