"""Choice of the physical form of a search from sizes."""

from __future__ import annotations

from dataclasses import dataclass

from ..operators.queue import capacity


@dataclass(frozen=True)
class PhysicalChoice:
    block_points: int
    lanes: int
    bsf: str
    refine: str
    round_size: int
    queue: int
    blocks: int


def choose(points: int, n: int, queries: int, cores: int, memory: int, est_survivors: float, per_thread: int = 10, threads: int = 4, blocks: int | None = None) -> PhysicalChoice:
    """memory: bytes of one task; blocks: how many there are, if they are cut already.

    Blocks hold at most a quarter of a task's memory and are many more than cores, but never so short that the
    halo is over a tenth of them; lanes keep two rows of the program, the windows and the bounds in the rest.
    """
    largest = max(8 * n, memory // 4 // 8)
    block = max(10 * n, min(largest, 1 << 20, -(-points // (4 * cores))))
    lanes = max(64, min(1 << 14, memory // 4 // (8 * 5 * (n + 1))))
    blocks = -(-points // block) if blocks is None else blocks
    # many survivors: work is in the exact distances, and bursts of them are better shared among tasks
    refine = "exchange" if est_survivors > 0.2 and blocks < 4 * cores else "fused"
    # few blocks a task: thresholds spread inside tasks; more: a sample first; very many: the wave before gives a better one than any sample
    bsf = "shared" if blocks <= 4 * cores else "waves" if blocks > 64 * cores and queries < 100 else "seeded"
    return PhysicalChoice(block, lanes, bsf, refine, max(lanes, block // 8), capacity(cores, threads, per_thread), blocks)
