"""Live sources: micro-batches as update events, and stateful stream operators."""
