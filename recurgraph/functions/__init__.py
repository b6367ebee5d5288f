"""Functions of time series: algebra, periods, runs, objectives, progressions."""
