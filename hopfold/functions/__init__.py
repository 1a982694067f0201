"""Column functions: vector algebra and reproducible draws."""
