"""Studies of job logs and of stored datasets."""
