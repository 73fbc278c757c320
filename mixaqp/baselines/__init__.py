"""What the light engine is compared with."""
