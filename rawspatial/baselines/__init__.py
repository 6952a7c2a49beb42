"""What the engine is compared with: the same answers by other means."""
