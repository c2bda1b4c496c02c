"""Methods on path sets: spaces, skylines, cubes, concatenation, trees and labels."""
