"""Intermediate tables in the folder that the driver and all executors share: those of the library."""

from __future__ import annotations

from ..sources.shared import new_folder, remove_written, shared_root, written

__all__ = ["new_folder", "remove_written", "shared_root", "written"]
