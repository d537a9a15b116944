"""Sources and sinks: given tables, interaction views, bucketed histories, event streams, synthetic interactions."""
