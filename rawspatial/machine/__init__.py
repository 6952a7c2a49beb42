"""State machines over raw text whose partial results merge associatively."""
