"""rivulet: incremental RDFS saturation on DataFrames, SQL and Structured Streaming."""
