"""Whole methods as plans: the estimator, its pipeline face, SQL face and experiments."""
