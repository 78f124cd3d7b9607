"""Predictors, the chain, scaling, baselines and measures."""
