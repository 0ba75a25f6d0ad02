"""Disturbance detection and coarse-to-fine exploration of many monthly series, on Spark."""
