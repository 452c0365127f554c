"""Searches within a group, their distribution, cursors, baselines, and relational operators around them."""
