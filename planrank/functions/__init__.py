"""Column functions on plans."""
