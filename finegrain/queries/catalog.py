"""All registered queries of the engine."""

from __future__ import annotations

from finegrain.queries import registry, relational, streams  # noqa: F401  (they register themselves)


def queries() -> dict:
    return dict(registry.QUERIES)


def oracles() -> dict[str, str]:
    return dict(registry.ORACLES)
