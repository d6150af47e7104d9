"""Word discovery in undelimited text on Spark."""
