"""rangefold: aggregates over condition-defined row sets, computed by folding point aggregates."""
