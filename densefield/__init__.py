"""densefield: dense regions of moving points on Spark."""
