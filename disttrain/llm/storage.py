"""Tables on shared storage, as the rest of the library keeps them."""

from __future__ import annotations

from ..sources.storage import discard, settle, shared_dir

__all__ = ["discard", "settle", "shared_dir"]
