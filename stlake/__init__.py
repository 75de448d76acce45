"""Space-time trajectories in a columnar lake, natively on Spark."""
