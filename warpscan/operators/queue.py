"""The bounded queue of candidates between pruning and exact distances."""

from __future__ import annotations


def capacity(cores: int, threads_per_core: int, per_thread: int) -> int:
    """Elements of the queue: a batch with per_thread candidates for each thread of each core."""
    if min(cores, threads_per_core, per_thread) < 1:
        raise ValueError("all three must be at least 1")
    return cores * threads_per_core * per_thread


class LocalQueue:
    """Batches of candidates of one pruner; ``size`` bounds the candidates in all of them."""

    def __init__(self, size: int):
        self.size, self.items, self.count = max(1, size), [], 0

    def room(self) -> int:
        return max(0, self.size - self.count)

    def push(self, item, count: int) -> bool:
        """Whether the queue is full now."""
        self.items.append(item)
        self.count += count
        return self.count >= self.size

    def drain(self) -> list:
        out, self.items, self.count = self.items, [], 0
        return out
