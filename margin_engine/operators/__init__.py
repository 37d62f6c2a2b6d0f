"""Preparation, sampling, estimation, solvers, models, scoring, measures and tuning."""
