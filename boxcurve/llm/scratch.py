"""Intermediate tables in the folder that the cluster shares; see ``boxcurve.plans.scratch``."""

from ..plans.scratch import Scratch, shared_dir

__all__ = ["Scratch", "shared_dir"]
