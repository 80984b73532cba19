"""typedcom: communities in typed graphs under neighbour-count rules, on DataFrames."""
