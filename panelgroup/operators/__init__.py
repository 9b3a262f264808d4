"""Operators on DataFrames: series, similarity, features, objective, accuracy and relational companions."""
