"""Rival forecasters, one pandas-free numeric class each, and the grouped Arrow operator that runs them."""

from nearcast.baselines.models import MODELS
from nearcast.baselines.run import forecasts, naive, trained

__all__ = ["MODELS", "forecasts", "naive", "trained"]
