"""Classifying evolving streams of which only a fraction is labelled, on Spark."""
