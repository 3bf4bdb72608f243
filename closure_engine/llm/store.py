"""Intermediate tables in the shared folder of the cluster."""

from closure_engine.sources.scratch import Scratch, shared_dir

__all__ = ["Scratch", "shared_dir"]
