"""Cost model, estimators, plan enumeration and optimizer."""
