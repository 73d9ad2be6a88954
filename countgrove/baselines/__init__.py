"""What the strategies are compared with."""
