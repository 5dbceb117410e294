"""Cost model, pivot choice, advice and measurement."""
