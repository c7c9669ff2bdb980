"""Column functions: cell states, histograms, wire sizes, time grids."""
