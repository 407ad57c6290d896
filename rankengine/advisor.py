"""Which method to take, from the stream model and what is asked of it."""

from __future__ import annotations

from .dyadic.sketch import params


def choose(deletions: bool, guarantee: bool = False, hard_space_cap: bool = False, log_u: int | None = None, eps: float = 0.01, skewed: bool = False) -> tuple[str, str]:
    """(method, why)."""
    if log_u is not None and 4 * 2**log_u <= max(262_144, params("signed", log_u, eps).bytes):
        return "small_universe", "one exact counter for each member takes less than a sketch"
    if deletions:
        if log_u is None:
            return "exact", "no comparison-based summary is sublinear under deletions"
        return "signed_blue", "signed counters need about a tenth of the unsigned ones' space, and reconciling the levels lowers their error" + (", most on skewed data" if skewed else "")
    if guarantee:
        return "band_batch", "deterministic, and as fast as the randomized methods"
    if hard_space_cap:
        return "halving", "its space is fixed in advance by eps alone"
    return "halving", "best of the insert-only methods in space and time at equal error"
