"""Column functions and the gram dictionary."""
