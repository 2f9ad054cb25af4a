"""Iterative plans: labelling, baselines, binning."""
