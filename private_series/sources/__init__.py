"""Tables, and the series views built from them."""

from private_series.sources.tables import load, save_series
from private_series.sources.views import events_profile, growth, points, replicate

__all__ = ["events_profile", "growth", "load", "points", "replicate", "save_series"]
