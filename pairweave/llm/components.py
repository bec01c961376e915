"""Connected components, as the matching engine finds them."""

from __future__ import annotations

from ..plans.components import components

__all__ = ["components"]
