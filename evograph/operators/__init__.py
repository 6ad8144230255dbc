"""Methods over topics and their graph: each takes and returns DataFrames."""
