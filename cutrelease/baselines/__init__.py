"""What the exact search is compared with."""
