"""Operators on DataFrames: filters, entities, index, matching, ranking, learning, measures."""
