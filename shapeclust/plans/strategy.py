"""Choices made from sizes when a plan is built."""

from __future__ import annotations

from dataclasses import dataclass

#: Bytes that one task may hold for centroids, their spectra, partial sums or correlations.
TASK_BYTES = 256 << 20


def choose_pairs(channels: int, length: int, left: int, right: int) -> str:
    """How to compute pairs: 'direct' sums in the engine for short series and few pairs; 'broadcast' the side whose values
    and spectra fit a task; else 'blocks' of both sides."""
    if length <= 64 and left * right <= 20_000:
        return "direct"
    small = min(left, right) * channels * length * 8
    return "broadcast" if small * 5 <= TASK_BYTES else "blocks"


@dataclass(frozen=True)
class ScanPlan:
    """How one clustering iteration runs: centroids per pass over a batch, salt of the first merge level."""

    centroid_block: int
    salt: int
    accumulator_bytes: int
    by_channel: bool = False


#: Multiplications of all decompositions of an iteration that the driver does itself.
DRIVER_WORK = 2 << 30


def plan_scan(k: int, channels: int, length: int, accumulator_values: int, tasks: int, scatter: bool = False) -> ScanPlan:
    """Centroid spectra stay under the task's bytes by blocks of centroids; merges use one level for few tasks, and a salt
    near the square root of the tasks beyond that. Scatter matrices that are large, or long to decompose, are made by
    cluster and channel (the salt is then of the members of one such pair)."""
    spectra = 16 * channels * 2 * length
    block = max(1, min(k, TASK_BYTES // max(1, spectra)))
    acc = 8 * accumulator_values
    if scatter and (acc > TASK_BYTES // 4 or k * channels * length**3 > DRIVER_WORK):
        if 16 * length * length > 4 * TASK_BYTES:
            raise ValueError(f"a scatter matrix of {length} values by {length} is too large for a task")
        return ScanPlan(block, max(1, -(-tasks // (k * channels))), acc, True)
    if acc > 4 * TASK_BYTES:
        raise ValueError(f"partial sums of {acc >> 20} MB per task: use fewer clusters, or the tall layout")
    return ScanPlan(block, 1 if tasks <= 64 else max(2, int(tasks**0.5)), acc)


def batch_rows(channels: int, length: int, target: int = 64 << 20) -> int:
    """Rows of an Arrow batch that keep it near `target` bytes."""
    return max(1, min(10_000, target // max(1, 8 * channels * length)))
