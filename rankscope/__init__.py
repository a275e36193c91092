"""rankscope: clusters of ranked query results on Spark."""
