"""Model selection: the scale of discretized distributions by cross-validation."""

from __future__ import annotations

from .cotrain import choose_scale as cross_validate_scale

__all__ = ["cross_validate_scale"]
