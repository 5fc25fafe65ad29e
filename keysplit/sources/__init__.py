"""Sources and sinks: packet views over the given tables, readers, writers, physical layouts."""
