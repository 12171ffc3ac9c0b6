"""DataFrame operators of the forecasting engine."""
