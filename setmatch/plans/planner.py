"""Choice of strategy from sizes, and the facade over the methods."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from ..functions.sizing import FilterSpec
from ..operators import bloom, exact, notify
from ..operators.watchset import plan_spec, staged, wires


def choose(spec: FilterSpec, limit: int = bloom.BROADCAST_ROWS) -> str:
    """``broadcast`` while the slices of all sites and the master stay below ``limit`` rows, else ``shuffle``."""
    rows = spec.site_bits * -(-spec.sites // 64)
    return "broadcast" if max(rows, spec.master_bits) <= limit else "shuffle"


def filter_notification_pays(matches, spec: FilterSpec, header: int = 512):
    """Whether a recipient's matches (a number or a column) are smaller as a filter than as wire values."""
    return spec.wire_bits * matches > spec.bits_per_item * matches + header


@dataclass(frozen=True)
class Engine:
    """``Engine(spec).match(members, method, detail)``; without a spec it is planned from the members."""

    spec: FilterSpec | None = None

    def match(self, members: DataFrame, method: str = "two_stage", mode: str = "shared", strategy: str = "auto", detail: str | None = None) -> DataFrame:
        spec = self.spec or plan_spec(members, sizing="plain" if method == "hybrid" else "nested")
        values = staged(wires(members, spec))
        strategy = choose(spec) if strategy == "auto" else strategy
        if method == "plain":
            found = exact.plain_match(values)
        elif method == "hybrid":
            found = bloom.hybrid_match(values, spec, earlier=mode == "arrival", strategy=strategy)
        elif method == "two_stage":
            found = bloom.two_stage_match(values, spec, mode, strategy)
        else:
            raise ValueError(f"no method {method!r}")
        return found if detail is None else notify.notify(found, detail)
