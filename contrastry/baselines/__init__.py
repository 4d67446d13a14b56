"""What the contrast operator is compared with."""
