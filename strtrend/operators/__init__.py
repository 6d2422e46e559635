"""Scores, rankings, sampling, incremental maintenance and simulation over (src, dst) graphs and (user, topic) mentions."""
