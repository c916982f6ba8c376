"""Mining and forecasting of time-stamped events with several categorical attributes, on Spark."""
