"""heavybox: exact and sampled placement of a fixed-size box over weighted planar points, on Spark."""
