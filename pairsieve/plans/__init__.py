"""Whole pipelines, presets, planning, workload settings and measures."""
