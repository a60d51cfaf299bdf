"""The samplers that bucket-min is compared with."""
