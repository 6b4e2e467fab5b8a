"""Mining of concise predictive rules on dense data, for Spark."""
