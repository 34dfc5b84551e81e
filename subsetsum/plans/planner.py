"""Choosing a sample size and foreseeing how deep a scan has to go, from counts alone."""

from __future__ import annotations

from dataclasses import dataclass

from ..functions.bounds import choose_k, envelope
from .store import PriorityStore


@dataclass(frozen=True)
class Plan:
    """A sample size, what it rests on, and the layers that should hold it."""

    k: int
    rests_on: str
    envelope: float
    layers: int
    rows: int


def layer_counts(store: PriorityStore) -> list[tuple[int, int]]:
    """(layer, rows) from the top, as the store's manifest has them."""
    return sorted(((k, n) for k, n in store.manifest().rows.items() if n), reverse=True)


def plan_scan(store: PriorityStore, eps: float, p: float | None = None, selectivity: float = 1.0) -> Plan:
    """The sample size for an error, and the layers to expect for a subset of this share of the rows."""
    k, rests_on = choose_k(eps, p)
    rows = layers = 0
    for _, n in layer_counts(store):
        layers, rows = layers + 1, rows + n
        if rows * selectivity >= k + 1:
            break
    return Plan(k, rests_on, envelope(k), layers, rows)
