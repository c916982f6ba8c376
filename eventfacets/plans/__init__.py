"""Plans of the methods: tensors, topic inference, forecasts, baselines and measures."""
