"""What a tuning session tunes."""
