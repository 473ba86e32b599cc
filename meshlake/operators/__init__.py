"""Refinement, layout, mapping, look-up, coalescing, baselines, measures and cost rules."""
