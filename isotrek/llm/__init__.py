"""Training-data operators: one module per operator, query digests in ``queries``."""
