"""The search for a split, on the driver, over the histogram alone."""
