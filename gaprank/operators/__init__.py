"""Methods, baselines and measures as functions of DataFrames."""
