"""Operators on DataFrames: cubing, mining, baselines, transactions and the relational surface."""
