"""Query front end and planning: language, selection on the index, evaluation as DataFrames."""
