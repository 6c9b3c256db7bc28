"""Tables, trees and concept graphs."""
