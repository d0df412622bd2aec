"""What several operators of this subpackage share."""

from __future__ import annotations

import uuid

from ..plans.graph import components
from ..plans.scratch import release, scratch_dir, stored

__all__ = ["components", "fresh", "release", "scratch_dir", "stored"]


def fresh(what: str) -> str:
    """A column name that no table of a user has."""
    return f"_{what}_{uuid.uuid4().hex}"
