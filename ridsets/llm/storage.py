"""Shared working storage of the library, under the names used here."""

from ridsets.sources.shared import fresh, shared_dir, written

__all__ = ["fresh", "shared_dir", "written"]
