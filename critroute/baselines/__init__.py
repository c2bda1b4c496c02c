"""The methods that the cube index is compared with."""
