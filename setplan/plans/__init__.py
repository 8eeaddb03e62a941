"""Grids, planners and cost models; pure Python, no Spark job."""
