"""Spark-native thinning of GPS trajectories and recovery of the road path driven."""
