"""Training-free forecasting of many sensor series, as DataFrame operators."""
