"""Points, fixtures, change feeds, generators and state tables."""
