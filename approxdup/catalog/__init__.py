"""Queries of the engine by name, with equivalent SQL where SQL can express them."""

from __future__ import annotations

from . import core, streams, surrounding


def queries() -> dict:
    return {n: f for m in (core, surrounding, streams) for n, (f, _) in m.Q.items()}


def oracle_sql() -> dict[str, str]:
    return {n: s for m in (core, surrounding, streams) for n, (_, s) in m.Q.items() if s}
