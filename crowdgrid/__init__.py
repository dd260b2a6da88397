"""crowdgrid: where moving objects will be crowded, as DataFrame, SQL and streaming plans."""
