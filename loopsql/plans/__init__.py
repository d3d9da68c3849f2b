"""Looking into physical plans."""
