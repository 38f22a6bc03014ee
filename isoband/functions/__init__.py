"""Score functions and score-space geometry as Spark column expressions."""

from isoband.functions.geometry import SCALE, band, cells_on_line, line_bound, n_lines, n_zones, zone
from isoband.functions.scores import Linear, Max, Min, Monotone

__all__ = ["SCALE", "Linear", "Max", "Min", "Monotone", "band", "cells_on_line", "line_bound", "n_lines", "n_zones", "zone"]
