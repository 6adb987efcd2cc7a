"""Private synthetic mobility trajectories, and training-data operators, on Spark."""
