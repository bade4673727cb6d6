"""Reachability on dense DAGs by chains, contours and relay labels, for Spark."""
