"""Exact distance-threshold outlier detection on Spark."""

from .params import OutlierParams

__all__ = ["OutlierParams"]
