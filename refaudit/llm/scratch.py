"""Intermediate tables in the shared folder, as the rest of the library has them."""

from refaudit.sources.scratch import Scratch, shared_root

__all__ = ["Scratch", "shared_root"]
