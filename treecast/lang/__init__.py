"""Text of paths and subscriptions to syntax trees."""
