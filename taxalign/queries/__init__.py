"""Every query of the library by name: ``(spark, sf_dir) -> DataFrame``."""

from __future__ import annotations

from collections.abc import Callable

from taxalign.queries import categories, evidence, graphs, reports, streams


def queries() -> dict[str, Callable]:
    out: dict[str, Callable] = {}
    for module in (evidence, categories, graphs, reports, streams):
        out |= {f.__name__: f for f in module.QUERIES}
    return out
