"""The methods that anchored search is compared with."""
