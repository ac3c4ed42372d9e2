"""Rank-one bilinear online learning and its comparison learners on Spark."""
