"""Methods: tokens, counts, samplers, exchange, placement, encoding, measures."""
