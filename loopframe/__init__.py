"""loopframe: iterative analytics as recursive tables on Spark DataFrames."""
