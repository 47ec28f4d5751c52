"""Bisimulation summaries of large labelled graphs on Spark DataFrames."""
