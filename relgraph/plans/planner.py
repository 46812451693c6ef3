"""Choices that the optimizer cannot make because they depend on weights and on the schema's shape."""

from __future__ import annotations


def linear_order(width_in: int, width_out: int) -> str:
    """A linear map and a linear aggregate commute: the narrower vector is what should cross the shuffle."""
    return "transform_first" if width_out < width_in else "aggregate_first"


def exchanged_layers(layers: int, mode: str) -> list[int]:
    """Layers whose partials cross parts: all of them for a plain relation partition, the last one when parts hold whole sub-metatrees."""
    if mode not in ("all", "top"):
        raise ValueError("mode is 'all' or 'top'")
    return list(range(1, layers + 1)) if mode == "all" else [layers]


def broadcast_fits(rows: int, row_bytes: int, limit: int = 64 << 20) -> bool:
    """Whether a side of known size may be broadcast."""
    return rows * row_bytes <= limit
