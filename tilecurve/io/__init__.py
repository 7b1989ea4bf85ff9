"""Sources, sinks, SQL functions and streams of matrices."""
