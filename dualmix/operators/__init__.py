"""Operators on rating cuboids: preparation, weighting, models, ranking, measures."""
