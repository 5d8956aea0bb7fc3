"""Method choice, scenarios and experiments."""
