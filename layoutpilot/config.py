"""Tuning constants. Those the method leaves open are marked as choices of this library."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Config:
    window_days: int = 30
    max_cols: int = 2
    alpha: float = 2.0
    theta: float = 1.1
    top_k: int = 6
    delta_bound: float = 1.0
    sample_cap_bytes: int = 200 * 1024**3
    rewrite_reads: float = 40.0  # one full rewrite costs twice twenty reads of the table
    trivial_bytes: int = 256 * 1024**2
    min_leaf_rows: int = 64  # choice
    min_share: float = 0.05  # choice
    min_scans_per_column: int = 3  # choice
    pool: int = 10  # choice
    min_scans: int = 20  # choice
    suspend_at: float = 1.0  # choice
    resume_at: float = 0.5  # choice


DEFAULT = Config()
