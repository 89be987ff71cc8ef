"""The methods that sweep-and-settle is compared with."""
