"""prefroute: personal travel preferences from past trajectories, on Spark DataFrames."""
