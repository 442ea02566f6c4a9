"""Column functions: similarities and features."""
