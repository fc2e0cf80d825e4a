"""Score functions, overlap policies and geometry."""
