"""Oracles, attempts, folds, the stitch, record readers, baselines and other line formats."""
