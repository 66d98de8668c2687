"""Components and what they are made of."""
