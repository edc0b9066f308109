"""Graph algorithms as frontier loops."""
