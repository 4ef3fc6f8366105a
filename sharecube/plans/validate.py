"""The rules of share and cube requests."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import types as T

from sharecube.functions import codes
from sharecube.plans.model import CubeSpec, ShareSpec


class ShareSpecError(ValueError):
    """A request that breaks a rule; ``rule`` names it."""

    def __init__(self, rule: str, detail: str):
        super().__init__(f"[{rule}] {detail}")
        self.rule = rule


def _known(schema: T.StructType, names: Sequence[str]) -> None:
    for name in names:
        if name not in schema.names:
            raise ShareSpecError("UNKNOWN_COLUMN", name)
        if isinstance(schema[name].dataType, T.MapType):
            raise ShareSpecError("UNGROUPABLE_TYPE", name)


def check_share(spec: ShareSpec, group_by: Sequence[str], schema: T.StructType | None = None) -> None:
    if not group_by:
        raise ShareSpecError("MISSING_GROUP_BY", "a share needs grouping columns")
    if not spec.breakdown_by:
        raise ShareSpecError("MISSING_BREAKDOWN", "the breakdown key is empty")
    if both := set(spec.total_by) & set(spec.breakdown_by):
        raise ShareSpecError("OVERLAPPING_KEYS", ", ".join(sorted(both)))
    if rest := [k for k in spec.keys if k not in group_by]:
        raise ShareSpecError("KEY_NOT_GROUPED", ", ".join(rest))
    if len(spec.total_by) > len(group_by) - 1:
        raise ShareSpecError("TOO_MANY_TOTAL_KEYS", ", ".join(spec.total_by))
    if schema is not None:
        _known(schema, spec.keys)


def check_cube(spec: CubeSpec, schema: T.StructType | None = None, max_pairs: int = 600_000) -> None:
    if not spec.dims:
        raise ShareSpecError("MISSING_GROUP_BY", "a cube needs dimensions")
    if len(set(spec.dims)) < len(spec.dims):
        raise ShareSpecError("REPEATED_DIMENSION", ", ".join(spec.dims))
    if len(spec.dims) > 30 or codes.pairs_in_cube(len(spec.dims)) > max_pairs:
        raise ShareSpecError("TOO_MANY_PAIRS", f"{len(spec.dims)} dimensions have {codes.pairs_in_cube(len(spec.dims))} pairs")
    if schema is not None:
        _known(schema, spec.dims)
