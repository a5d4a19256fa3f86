"""Plans made of operators: planting, significance, measures, smoothing, workloads, registered queries."""
