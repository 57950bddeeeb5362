"""The methods: history, sampling, clustering, forecasting, index advice, measures."""
