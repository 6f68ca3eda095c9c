"""Operators over DataFrames: term selection, scoring, links, learners, priorities, measures."""
