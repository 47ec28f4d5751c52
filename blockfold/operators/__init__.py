"""Refinement loops, summaries, measures, audits, baselines, exploration."""
