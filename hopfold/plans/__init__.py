"""Layer programs, their classification and planning, and training."""
