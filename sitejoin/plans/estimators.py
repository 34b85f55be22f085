"""Estimators of cardinalities and sizes, as SQL text that any engine evaluates."""

from __future__ import annotations


def join_card(c_outer: str, c_inner: str, filter_factor: str) -> str:
    return f"{c_outer} * {c_inner} * {filter_factor}"


def distinct_draws(n: str, d: str) -> str:
    """Distinct values after n uniform draws from d."""
    return f"{d} * (1.0 - pow(1.0 - 1.0 / {d}, {n}))"


def set_bits(bits: str, distinct: str, hashes: int = 1) -> str:
    """Expected set bits of a vector of ``bits``."""
    return f"{bits} * (1.0 - exp(-{hashes}.0 * {distinct} / {bits}))"


def filtered(bits: str, set_: str, semijoin: str, card: str, distinct: str, form: str = "printed") -> str:
    """Expected survivors of a vector. 'printed' counts coinciding bits of distinct keys; 'per_tuple' false positives
    among the tuples without a partner, which does not fall short when keys repeat."""
    if form == "per_tuple":
        return f"{semijoin} + ({card} - {semijoin}) * {set_} / {bits}"
    return f"{semijoin} + {set_} * (1.0 - exp(-(1.0 - {semijoin} * 1.0 / {card}) * {distinct} / {bits}))"


def prefer_fetch(outer: str, inner: str, width: str, filter_factor: str, form: str = "minimum") -> str:
    """The sufficient condition for fetching matches, as a minimum or as its two parts; both agree up to rounding."""
    if form == "parts":
        return f"({outer} < {inner} * {width} / 4096.0 / 2 and {outer} * {inner} * {filter_factor} < {inner})"
    return f"({outer} < least({inner} * {width} / 8192.0, 1.0 / {filter_factor}))"
