"""Structure inference, discrepancy detection, transforms and splits."""
