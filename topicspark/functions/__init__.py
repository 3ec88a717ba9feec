"""Column expressions: counter-based draws, log-gamma, row sizes."""
